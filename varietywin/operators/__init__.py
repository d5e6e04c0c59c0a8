"""Plan fragments: cells and bands, groups, generic relational operators, Arrow kernels."""
