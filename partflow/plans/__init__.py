"""Round loops, states and their storage."""
