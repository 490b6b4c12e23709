"""Stream probing."""
