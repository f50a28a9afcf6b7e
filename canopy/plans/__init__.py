"""What to compute in which order and where: table inventories, levels, graphs, pair placement, giant pairs."""
