"""Workload generators; every draw is a hash, so a trace can be made again anywhere."""
