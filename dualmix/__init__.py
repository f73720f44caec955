"""Interest and context mixtures over user-time-item ratings, as Spark DataFrame jobs."""
