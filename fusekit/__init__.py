"""Declarative fusion of heterogeneous, duplicate-ridden and contradictory tables on PySpark."""
