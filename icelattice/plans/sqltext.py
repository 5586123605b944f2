"""SQL text of cubes, for oracles and for the SQL surface."""

from __future__ import annotations

from collections.abc import Sequence


def cube_sql(base: str, dims: Sequence[str], min_sup: int, extra: str = "") -> str:
    """dims, gid, cnt of GROUP BY CUBE with a threshold; extra: more aggregates, each after a comma."""
    names = ", ".join(dims)
    return f"SELECT {names}, CAST(grouping({names}) AS BIGINT) AS gid, CAST(count(*) AS BIGINT) AS cnt{extra} FROM ({base}) AS base GROUP BY CUBE({names}) HAVING count(*) >= {min_sup}"


def spark_cube_sql(view: str, dims: Sequence[str], min_sup: int) -> str:
    names = ", ".join(f"`{d}`" for d in dims)
    return f"SELECT {names}, grouping_id({names}) AS gid, count(*) AS cnt FROM {view} GROUP BY CUBE({names}) HAVING count(*) >= {min_sup}"


def grouping_sets_sql(base: str, dims: Sequence[str], sets: Sequence[Sequence[str]], min_sup: int) -> str:
    """The same for chosen cuboids only."""
    names = ", ".join(dims)
    groups = ", ".join("(" + ", ".join(s) + ")" for s in sets)
    return f"SELECT {names}, CAST(grouping({names}) AS BIGINT) AS gid, CAST(count(*) AS BIGINT) AS cnt FROM ({base}) AS base GROUP BY GROUPING SETS ({groups}) HAVING count(*) >= {min_sup}"
