"""Live distributions and live classification."""
