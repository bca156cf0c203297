"""Table plans, archives, and the compress and decompress pipelines."""
