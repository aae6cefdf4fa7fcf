"""Queries of the search engine and their SQL twins."""

from __future__ import annotations


def _parts():
    from xform_search.catalog import relational, search, workloads

    return [search.catalog(), relational.catalog(), workloads.catalog()]


def queries() -> dict:
    return {name: query for own, _ in _parts() for name, query in own.items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql() if callable(sql) else sql for _, own in _parts() for name, sql in own.items()}


def flagship(spark, sf_dir: str):
    """Nearest rows to affine subspaces: method, index and sketch chosen from the table."""
    from xform_search.catalog.search import K, shown, subspaces
    from xform_search.plans.planner import VectorTable
    from xform_search.plans.reduce import subspace_min_dist
    from xform_search.sources.features import embeddings

    table = VectorTable.of(embeddings(spark, sf_dir))
    return shown(table.search([subspace_min_dist(i, s, K) for i, s in enumerate(subspaces())], K))
