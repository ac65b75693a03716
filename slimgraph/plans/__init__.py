"""Requests, the two-stage miner, the backbone index and the general framework."""
