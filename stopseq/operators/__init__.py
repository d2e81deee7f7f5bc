"""Preparation methods and the relational operators around the miner."""
