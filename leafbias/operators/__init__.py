"""Index packing, samplers, baselines, clusterers and relational operators."""
