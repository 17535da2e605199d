"""Kernels (rolling hashes, the chunkers' state machines) and the functions registered for SQL."""
