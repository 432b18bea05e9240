"""Labels folded along and across the paths of labelled relations, as PySpark plans."""
