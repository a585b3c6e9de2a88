"""Planning: lattice and trees, dimension orders, cuts, costs. Driver-side arithmetic and small metadata DataFrames."""
