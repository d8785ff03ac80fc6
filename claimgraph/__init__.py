"""claimgraph: joint record linkage and data fusion as Spark DataFrame plans."""
