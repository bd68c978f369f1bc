"""Methods on item streams and baskets."""
