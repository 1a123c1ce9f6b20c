"""Column expressions: floors, admissibility, canonical order, sampling hashes."""
