"""Iterative analytics over changing graphs as DataFrame plans."""
