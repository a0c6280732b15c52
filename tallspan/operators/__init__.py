"""Products, orthonormalisation, factorizations, scores, selection and measures."""
