"""Registered queries of the methods, with DuckDB SQL for the same tables."""
