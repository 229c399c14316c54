"""Scenarios: roaming collectors, flooding, federated databases, privacy."""
