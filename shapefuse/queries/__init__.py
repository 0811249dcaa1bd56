"""All queries by name and the SQL of those that DuckDB can express."""


def all_queries() -> dict:
    from shapefuse.queries import methods, relational  # noqa: F401

    return dict(methods.QUERIES)


def all_sql() -> dict[str, str]:
    from shapefuse.queries import methods, relational  # noqa: F401

    return dict(methods.SQL)
