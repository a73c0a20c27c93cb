"""Engines: restarts, refinement, pull, hybrid and the baselines they are compared with."""
