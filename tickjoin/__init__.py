"""Repeated spatial joins over moving objects, declared as Spark plans."""
