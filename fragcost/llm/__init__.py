"""Training-data operators: ten corpus-scale methods that nothing else in the library imports."""
