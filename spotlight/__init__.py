"""Spark engine for spotlight queries: the regions of a fact table in which an object ranks best."""
