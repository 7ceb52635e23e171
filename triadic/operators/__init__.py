"""Graph operators: preparation, triangle methods, coefficients, motifs, baselines and measures."""
