"""rawsieve: predicate evaluation on raw bytes ahead of parsing, for Spark."""
