"""Column functions: hashing, features, register algebra, estimators, moments, expressions, theory, measures."""
