"""Column functions of the engine and their SQL names."""
