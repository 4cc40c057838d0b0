"""Exact answers in DuckDB SQL."""
