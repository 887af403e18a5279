"""topictree: text collections kept in a tree of topics, on Spark."""
