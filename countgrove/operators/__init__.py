"""Class-count tables and what is computed from them."""
