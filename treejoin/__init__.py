"""treejoin: containment joins over tree-coded data, expressed as Spark equi-joins."""
