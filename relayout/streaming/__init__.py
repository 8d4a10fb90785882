"""Edge streams from events."""
