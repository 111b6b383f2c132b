"""Tables and feeds."""
