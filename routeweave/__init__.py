"""Federated route planning over many linked maps, on Spark."""
