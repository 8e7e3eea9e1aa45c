"""Best-effort multiway spatial matching on Spark."""
