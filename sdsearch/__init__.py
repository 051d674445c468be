"""Search in large collections of small graphs for those that hold a query's shape within a label distance."""
