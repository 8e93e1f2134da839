"""Structure in categorical tables and collections of sets, found by propagating weights along co-occurrence."""
