"""Shared evaluation of very many standing queries on changing tables, as Spark plans."""
