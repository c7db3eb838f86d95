"""Path queries over shredded trees, on Spark."""
