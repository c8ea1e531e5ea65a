"""Iterative, model-centric learning on Spark: collectives, computation models, kernels and algorithms as DataFrame plans."""
