"""The shapes that all modules share.

An ontology is one long table of triples and one of entities; where an axiom comes from and how sure it is are columns,
so that a merge needs no second structure to look that up.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

# The vocabulary of axioms. Any other predicate is a property of the ontology itself.
SUB_CLASS, INSTANCE, DISJOINT, SUB_PROPERTY = "sub_class_of", "instance_of", "disjoint_with", "sub_property_of"
EQUIV_CLASS, SAME_AS, EQUIV_PROPERTY = "equivalent_class", "same_as", "equivalent_property"
DOMAIN, RANGE = "domain", "range"
EQUIVALENCES = (EQUIV_CLASS, SAME_AS, EQUIV_PROPERTY)
SCHEMA_PREDICATES = (SUB_CLASS, INSTANCE, DISJOINT, SUB_PROPERTY, *EQUIVALENCES, DOMAIN, RANGE)

# Origins from the strongest claim to the weakest, kinds of entities, grounds of correspondences
# (terminological, internal structure, external structure, extensional, semantic).
ORIGINS = ("master", "bridge", "learned", "inferred")
KINDS = ("class", "individual", "property")
GROUNDS = ("T", "IS", "ES", "E", "S")

AXIOM = "s string, p string, o string, origin string, confidence double"
ENTITY = "id string, kind string, label string"
CORRESPONDENCE = "e_l string, e_m string, kind string, relation string, method string, ground string, strength double"


@dataclass(frozen=True)
class Ontology:
    axioms: DataFrame
    entities: DataFrame

    def where(self, predicate: str) -> DataFrame:
        """(s, o) of the axioms with that predicate."""
        return self.axioms.where(self.axioms.p == predicate).select("s", "o")
