"""Uniform, independent samples of multi-way joins, natively on Spark."""
