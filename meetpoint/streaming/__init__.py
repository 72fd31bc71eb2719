"""Groups that arrive as a stream of located events."""
