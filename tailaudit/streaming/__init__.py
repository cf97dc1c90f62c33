"""Live scoring."""
