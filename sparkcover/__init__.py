"""sparkcover: direct mining of class-discriminative itemsets as Spark plans."""
