"""Cost polynomials, scalar function catalogue and user-defined functions."""
