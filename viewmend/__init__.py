"""Keeps materialized views alive when the sources under them change."""
