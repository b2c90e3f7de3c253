"""Ranked joins and the relational kit they are made of."""
