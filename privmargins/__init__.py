"""Private, accurate and mutually consistent marginal tables on Spark."""
