"""Operators of the elasticity engine."""
