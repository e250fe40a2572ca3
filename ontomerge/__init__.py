"""Ontology integration on Spark: learn, align, negotiate, merge, repair, augment, compare, rank and phrase."""
