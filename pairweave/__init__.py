"""One-to-one matching joins and corpus operators on Spark."""
