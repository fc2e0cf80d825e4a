"""Region queries and their statistics over streams of events."""
