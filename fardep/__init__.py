"""Long-context training curricula out of short documents, planned as Spark DataFrame work."""
