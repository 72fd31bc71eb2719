"""Group meeting-point queries on road networks, set-at-a-time on Spark."""
