"""Value queries over continuous fields, on Spark."""
