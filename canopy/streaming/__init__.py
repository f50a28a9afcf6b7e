"""Trees from streams of events."""
