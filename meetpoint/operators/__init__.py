"""The meeting-point methods, their baselines and their measures."""
