"""cubefind: best-scoring findings in an aggregate lattice, as Spark DataFrame plans."""
