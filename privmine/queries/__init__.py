"""Queries over the given tables, one or more for each method."""


def load_all() -> tuple[dict, dict]:
    """(queries, SQL) of all modules."""
    from privmine.queries import mining, private, registry, relational, streams, surface, workloads  # noqa: F401

    return registry.QUERIES, registry.SQL
