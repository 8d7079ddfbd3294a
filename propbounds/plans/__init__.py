"""Session, scratch tables and plan checks."""
