"""Functions of the elasticity engine."""
