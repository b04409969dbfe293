"""Compositions: the miner, measures, experiments."""
