"""Streaming of the elasticity engine."""
