"""Complete and partial data cubes on Spark, planned over trees of the cuboid lattice."""
