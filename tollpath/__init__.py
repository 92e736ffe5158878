"""Budget-constrained routing over time-dependent graphs, as PySpark DataFrame plans."""
