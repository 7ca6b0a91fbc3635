"""Temporal record linkage and profile augmentation, as Spark DataFrame operators."""
