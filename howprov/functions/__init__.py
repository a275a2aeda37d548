"""Terms, node keys, formulas, semirings and polynomials."""
