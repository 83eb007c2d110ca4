"""Shared execution of many k-means tasks over the same data, on Spark."""
