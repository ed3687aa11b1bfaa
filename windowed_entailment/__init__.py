"""Windowed entailment: consequences of a rule program over sliding windows of triples, on Spark DataFrames."""
