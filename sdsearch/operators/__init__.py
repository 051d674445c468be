"""Operators on graphs: enumeration, index, range queries, weights, independent sets, matching, and relational ones."""
