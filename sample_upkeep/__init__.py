"""Deferred maintenance of large uniform samples on Spark: logs, refresh plans, costs, estimates."""
