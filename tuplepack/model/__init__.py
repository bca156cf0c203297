"""Autoencoders, mixtures of experts, their training, their integer form and the search for their shape."""
