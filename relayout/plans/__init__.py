"""Orders of products, their costs, step lists and replica counts."""
