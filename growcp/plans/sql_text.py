"""SQL renderings of tensors, factors and updates, as oracles for the DataFrame plans."""

from __future__ import annotations

MONTH = "(year({0}) - 1995) * 12 + month({0}) - 1"


def coo(keys: list[str], value: str, source: str) -> str:
    columns = ", ".join(f"CAST({k} AS BIGINT) AS i{n}" for n, k in enumerate(keys, 1))
    groups = ", ".join(str(n) for n in range(1, len(keys) + 1))
    return f"(SELECT {columns}, CAST({value} AS DOUBLE) AS v FROM {source} GROUP BY {groups} HAVING {value} <> 0)"


_FACTS = "lineitem JOIN orders ON l_orderkey = o_orderkey"
ORDER_MONTH, SHIP_MONTH = MONTH.format("o_orderdate"), MONTH.format("l_shipdate")
PURCHASE = coo(["o_custkey", "l_partkey", ORDER_MONTH], "sum(l_quantity)", _FACTS)
PURCHASE4 = coo(["o_custkey", "l_partkey", "l_suppkey", ORDER_MONTH], "sum(l_quantity)", _FACTS)
SUPPLY = coo(["l_suppkey", "l_partkey", SHIP_MONTH], "sum(l_quantity)", "lineitem")
_BENT = f"(SELECT (i1 * i1 * i1) // (a * a) AS x1, (i2 * i2 * i2) // (b * b) AS x2, i3 AS x3, v AS x FROM {PURCHASE}, (SELECT max(i1) + 1 AS a, max(i2) + 1 AS b FROM {PURCHASE}))"
SKEWED = coo(["x1", "x2", "x3"], "sum(x)", _BENT)
BUYERS = "(SELECT DISTINCT CAST(o_custkey AS BIGINT) AS i FROM orders WHERE o_custkey IS NOT NULL)"
MARKET = coo(["c_nationkey", "CAST(regexp_extract(p_brand, '([0-9]+)$', 1) AS BIGINT) - 1", ORDER_MONTH], "sum(l_quantity)", f"{_FACTS} JOIN part ON l_partkey = p_partkey JOIN customer ON o_custkey = c_custkey")
_TYPES = "(SELECT event_type AS kind, row_number() OVER (ORDER BY event_type) - 1 AS type_no FROM (SELECT DISTINCT event_type FROM events))"
MARKET_INDICES = [
    f"(SELECT DISTINCT CAST({key} AS BIGINT) AS i{n} FROM {table} WHERE {key} IS NOT NULL)"
    for n, (key, table) in enumerate((("c_nationkey", "customer"), ("(CAST(regexp_extract(p_brand, '([0-9]+)$', 1) AS BIGINT) - 1)", "part"), (f"({ORDER_MONTH})", "orders")), 1)
]
HOUR = "(date_diff('second', TIMESTAMP '2024-01-01', date_trunc('second', ts)) // 3600)"
ACTIVITY = coo(["user_id", "type_no", HOUR], "count(*)", f"events JOIN {_TYPES} ON event_type = kind")
USER_TYPE = coo(["user_id", "type_no"], "count(*)", f"events JOIN {_TYPES} ON event_type = kind")


def scatter(i: str, salt: int, size: int) -> str:
    spread = f"(({i} * {pow(48271, salt + 3, 2147483647)} + 12345) % 2147483647)"
    return f"({spread} * {spread} % 2147483629 % {size})"


DRAWN = "(SELECT CAST(o_orderkey AS BIGINT) AS i FROM orders WHERE o_orderkey IS NOT NULL)"


def uniform(shape: tuple[int, ...]) -> str:
    return coo([scatter("i", n, s) for n, s in enumerate(shape, 1)], "count(*)", DRAWN)


MARKET_SHAPE = (25, 25, 80)


def factor(i: str, r: int, mode: int) -> str:
    """Entry of the integer test factors."""
    return f"CAST((7 * {i} + {13 * r + 5 * mode}) % 11 - 5 AS DOUBLE)"


def start(i: str, r: int, mode: int, seed: int = 1) -> str:
    return f"((({i} % 9973) * ({i} % 9973) * 31 + ({i} % 9973) * {7919 * (r + 1) + 104729 * mode} + {r * r * 613 + mode * 1299709 + seed * 15485863}) % 9973 + 1) / 9974.0"


def box(shape, names=("i1", "i2", "i3", "i4")) -> str:
    return "(" + " AND ".join(f"{c} < {s}" for c, s in zip(names, shape)) + ")"


def sub(old) -> str:
    return "(" + " + ".join(f"CASE WHEN i{n} >= {s} THEN {1 << (n - 1)} ELSE 0 END" for n, s in enumerate(old, 1)) + ")"


def kernel(source: str, order: int, n: int, rank: int, extra: str = "") -> str:
    terms = ", ".join("sum(v * " + " * ".join(factor(f"i{k}", r, k) for k in range(1, order + 1) if k != n) + f") AS m{r}" for r in range(rank))
    lead = f"{extra}, " if extra else ""
    return f"SELECT {lead}i{n} AS idx, {terms} FROM {source} GROUP BY {lead}i{n}"


def walk_greedy(name: str, hist: str, p: int) -> str:
    """CTEs of the contiguous partitioner as a recursive walk: (idx, nnz, part). hist: a relation (idx, nnz)."""
    full = f"""{name}_h AS (SELECT g.idx, coalesce(h.nnz, 0) AS nnz FROM (SELECT unnest(generate_series(0, (SELECT max(idx) FROM {hist}))) AS idx) g LEFT JOIN {hist} h ON g.idx = h.idx),
      {name}_t AS (SELECT sum(nnz) * 1.0 / {p} AS w FROM {name}_h)"""
    fits = f"cp >= {p - 1} OR cs + h.nnz < w OR cn = 0 OR (cs + h.nnz - w) < (w - cs)"
    closes = f"cp < {p - 1} AND cs + h.nnz >= w"
    seeded = f"cp + 1 < {p - 1} AND h.nnz >= w"
    return f"""{full},
      {name}_w AS (SELECT CAST(-1 AS BIGINT) AS idx, CAST(0 AS BIGINT) AS nnz, 0 AS part, 0 AS cp, CAST(0 AS DOUBLE) AS cs, 0 AS cn
        UNION ALL SELECT h.idx, h.nnz,
          CASE WHEN {fits} THEN cp ELSE cp + 1 END,
          CASE WHEN {fits} THEN (CASE WHEN {closes} THEN cp + 1 ELSE cp END) WHEN {seeded} THEN cp + 2 ELSE cp + 1 END,
          CASE WHEN {fits} THEN (CASE WHEN {closes} THEN 0.0 ELSE cs + h.nnz END) WHEN {seeded} THEN 0.0 ELSE h.nnz END,
          CASE WHEN {fits} THEN (CASE WHEN {closes} THEN 0 ELSE cn + 1 END) WHEN {seeded} THEN 0 ELSE 1 END
        FROM {name}_w JOIN {name}_h h ON h.idx = {name}_w.idx + 1, {name}_t),
      {name} AS (SELECT idx, nnz, part FROM {name}_w WHERE idx >= 0)"""


def walk_maxmin(name: str, hist: str, p: int) -> str:
    """CTEs of the max-min partitioner with the loads as a list: (idx, nnz, part)."""
    at = f"list_position(loads, list_min(loads))"
    return f"""{name}_h AS (SELECT g.idx, coalesce(h.nnz, 0) AS nnz FROM (SELECT unnest(generate_series(0, (SELECT max(idx) FROM {hist}))) AS idx) g LEFT JOIN {hist} h ON g.idx = h.idx),
      {name}_o AS (SELECT idx, nnz, row_number() OVER (ORDER BY nnz DESC, idx) AS rn FROM {name}_h WHERE nnz > 0),
      {name}_w AS (SELECT CAST(0 AS BIGINT) AS rn, CAST(-1 AS BIGINT) AS idx, CAST(0 AS BIGINT) AS nnz, CAST(0 AS BIGINT) AS part, list_transform(range({p}), lambda x: CAST(0 AS BIGINT)) AS loads
        UNION ALL SELECT o.rn, o.idx, o.nnz, {at} - 1, list_transform(loads, lambda x, i: CASE WHEN i = {at} THEN x + o.nnz ELSE x END)
        FROM {name}_w JOIN {name}_o o ON o.rn = {name}_w.rn + 1),
      {name} AS (SELECT idx, nnz, part FROM {name}_w WHERE rn > 0 UNION ALL SELECT idx, nnz, idx % {p} FROM {name}_h WHERE nnz = 0)"""


def sweep(source: str, old, new, rank: int, mu: float, modes: int = 3) -> str:
    """One sweep of updates over three modes as chained CTEs f1, f2, f3 (idx, a0..), for rank 1 or 2.

    Start rows and previous factors are the engine's start numbers; with an empty old box this is the static step.
    """
    rs = [(r, s) for r in range(rank) for s in range(rank)]
    out = [f"z AS (SELECT * FROM {source} t WHERE {box(new)}" + (f" AND NOT {box(old)})" if all(old) else ")")]
    for n in range(1, 4):
        cols = ", ".join(f"{start('idx', r, n)} AS a{r}" for r in range(rank))
        out.append(f"p{n} AS (SELECT idx, {cols} FROM (SELECT unnest(generate_series(0, {new[n - 1] - 1})) AS idx))")
        out.append(f"f{n}_0 AS (SELECT * FROM p{n})")
    now = {n: f"f{n}_0" for n in (1, 2, 3)}
    for n in range(1, modes + 1):
        others = [k for k in (1, 2, 3) if k != n]
        for k in others:
            o = old[k - 1]
            sums = ", ".join(
                f"coalesce(sum(f.a{r} * f.a{s}) FILTER (WHERE f.idx < {o}), 0) AS o{r}{s}, coalesce(sum(f.a{r} * f.a{s}) FILTER (WHERE f.idx >= {o}), 0) AS n{r}{s}, coalesce(sum(p.a{r} * f.a{s}) FILTER (WHERE f.idx < {o}), 0) AS x{r}{s}"
                for r, s in rs
            )
            out.append(f"g{n}_{k} AS (SELECT {sums} FROM {now[k]} f JOIN p{k} p ON f.idx = p.idx)")
        b, c = others
        d = ", ".join(
            f"(b.o{r}{s} + b.n{r}{s}) * (c.o{r}{s} + c.n{r}{s}) AS e{r}{s}, (b.o{r}{s} + b.n{r}{s}) * (c.o{r}{s} + c.n{r}{s}) - {1 - mu} * b.o{r}{s} * c.o{r}{s} AS d{r}{s}, {mu} * b.x{r}{s} * c.x{r}{s} AS w{r}{s}"
            for r, s in rs
        )
        out.append(f"s{n} AS (SELECT {d} FROM g{n}_{b} b, g{n}_{c} c)")
        m = ", ".join(f"sum(v * fb.a{r} * fc.a{r}) AS m{r}" for r in range(rank))
        out.append(f"m{n} AS (SELECT i{n} AS idx, {m} FROM z JOIN {now[b]} fb ON fb.idx = i{b} JOIN {now[c]} fc ON fc.idx = i{c} GROUP BY i{n})")

        def solved(letter: str, y: list[str], r: int) -> str:
            if rank == 1:
                return f"({y[0]}) / {letter}00"
            det = f"({letter}00 * {letter}11 - {letter}01 * {letter}10)"
            return f"(({y[0]}) * {letter}11 - ({y[1]}) * {letter}10) / {det}" if r == 0 else f"(({y[1]}) * {letter}00 - ({y[0]}) * {letter}01) / {det}"

        fresh = [f"coalesce(m{r}, 0)" for r in range(rank)]
        kept = [" + ".join(f"p.a{q} * w{q}{r}" for q in range(rank)) + f" + coalesce(m{r}, 0)" for r in range(rank)]
        cols = ", ".join(f"CASE WHEN p.idx < {old[n - 1]} THEN {solved('d', kept, r)} ELSE {solved('e', fresh, r)} END AS a{r}" for r in range(rank))
        out.append(f"f{n} AS (SELECT p.idx, {cols} FROM p{n} p LEFT JOIN m{n} ON m{n}.idx = p.idx, s{n})")
        now[n] = f"f{n}"
    return "WITH " + ", ".join(out)
