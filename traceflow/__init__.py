"""Analysis of long, time-sorted record streams on Spark."""
