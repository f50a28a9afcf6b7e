"""Functions of single trees: structure, scalar functions, SQL names."""
