"""Sources of the elasticity engine."""
