"""Burst signatures of applications, mined from aggregate throughput logs on Spark."""
