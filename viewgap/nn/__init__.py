"""A small numpy toolkit for the networks: reverse-mode tensors, layers, optimiser."""
