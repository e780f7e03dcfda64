"""Methods over DataFrames: graph scores, indexes, statistics, phrases, keywords, directory, similarity, queries."""
