"""Relational and exchange operators, DataFrame in, DataFrame out."""
