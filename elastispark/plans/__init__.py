"""Plans of the elasticity engine."""
