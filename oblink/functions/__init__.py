"""Column functions: portable hashes, grams and signatures, shares."""
