"""Index building, access primitives and bounds."""
