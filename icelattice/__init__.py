"""icelattice: full and iceberg data cubes on Spark by major/minor factorization."""
