"""The models: sparse-deep, network embedding, graph neural and jointly trained ones."""
