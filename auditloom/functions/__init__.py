"""Column functions: hashed draws, confidence bounds, deviation measures."""
