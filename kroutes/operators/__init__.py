"""Operators: graph assembly, distances, landmarks, slices, searches and solvers."""
