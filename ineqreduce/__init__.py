"""Spark-native reduction of join queries made of =, <, >, <= and >= clauses.

For every relation of a query: exactly the rows that take part in some answer.
"""
