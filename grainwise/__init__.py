"""Choose, store and query the group-by views of a data cube on Spark."""
