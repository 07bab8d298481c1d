"""Streams over events: windows, running scores, dynamic associations, index appends."""
