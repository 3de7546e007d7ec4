"""Flat n-ary star-join planning for conjunctive graph and relational queries on Spark."""
