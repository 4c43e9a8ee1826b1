"""Inputs: the given tables as a knowledge base's raw material."""
