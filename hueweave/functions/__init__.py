"""Column functions: vertex colours and cell numbers."""
