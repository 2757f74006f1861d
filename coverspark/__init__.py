"""Multi-table coverage analysis on Spark."""
