"""Algebras of labels, their laws, and the numpy kernels over them."""
