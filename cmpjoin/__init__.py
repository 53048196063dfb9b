"""Joins with comparisons across relations, evaluated on Spark in time near input plus output."""
