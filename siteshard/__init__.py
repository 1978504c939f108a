"""Ownership-based fragmentation and asynchronous replication of tables on Spark."""
