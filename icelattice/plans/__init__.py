"""Planning: cube specs, major selection, lattice factorization, costs, SQL text."""
