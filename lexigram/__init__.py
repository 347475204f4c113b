"""Wildcard search of large vocabularies with compressed n-gram indexes on Spark."""
