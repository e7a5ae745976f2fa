"""Relational imputation and cleaning on Spark."""
