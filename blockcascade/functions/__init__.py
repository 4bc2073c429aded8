"""Block kernels: encodings, cascade, selection, and the functions registered for SQL."""
