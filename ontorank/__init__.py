"""Concept-based document search over an is-a hierarchy, as Spark plans."""
