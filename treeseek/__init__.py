"""Concept-aware keyword search over tree documents, expressed as Spark plans."""
