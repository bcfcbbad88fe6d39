"""Iterative graph analytics on Spark with thrifty edge reads, and the operators around it."""
