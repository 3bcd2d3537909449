"""Column functions: text analysis, attribute scores, tree scores."""
