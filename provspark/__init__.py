"""provspark: training-data provenance and contamination auditing on Spark."""
