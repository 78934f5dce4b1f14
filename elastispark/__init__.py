"""Elastic behaviour of layered services, analysed on Spark."""
