"""Methods that answer queries."""
