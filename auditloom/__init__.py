"""A data-auditing engine for Spark: learns how attributes depend on each other and ranks the records that deviate."""
