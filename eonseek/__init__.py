"""Spark-native time-travel containment search: layouts, ensembles, synthesis and upkeep."""
