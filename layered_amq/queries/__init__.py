"""Registered queries and their SQL oracles, by theme; each module has QUERIES and ORACLE_SQL."""
