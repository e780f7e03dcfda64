"""A Spark-first engine for building, scoring and querying a web-search collection."""
