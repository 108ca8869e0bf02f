"""Transitive closure of very large edge tables on Spark."""
