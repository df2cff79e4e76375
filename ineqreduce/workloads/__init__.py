"""The experiment queries on the given tables, with SQL that checks them."""
