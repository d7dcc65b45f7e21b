"""Methods that build local-global trees, and queries on them."""
