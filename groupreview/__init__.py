"""Group large document collections for review: near-duplicate groups, concept
groups and conversation threads as Spark DataFrame plans."""
