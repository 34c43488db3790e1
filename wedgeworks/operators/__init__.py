"""Operators on graphs: preparation, solvers, heavy vertices, baselines, measures and uses of triangles."""
