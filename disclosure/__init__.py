"""Limited disclosure for Spark: cell-level policy enforcement as plain DataFrame plans."""
