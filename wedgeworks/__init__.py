"""wedgeworks: triangle enumeration and analysis of very large graphs on PySpark."""
