"""Configurations, ensembles, cost, features, learned model, synthesis and upkeep."""
