"""Column functions: order-preserving keys and sets of version numbers."""
