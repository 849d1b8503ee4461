"""Where baskets, sequences and taxonomies come from."""
