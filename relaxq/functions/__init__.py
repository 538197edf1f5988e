"""Column functions: relaxation amounts, dominance, scores, distances."""
