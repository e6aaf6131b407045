"""Event streams as growing graphs."""
