"""The experiment workloads: query sets, and the tables of measures that each experiment reports."""

from __future__ import annotations

from functools import reduce
from itertools import combinations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.datasets import RELATIONS, relation
from ..sources.layouts import LAYOUTS, PAGE_ENTRIES
from .meter import MEASURES, RECTANGLES, SPATIAL, mix_pages, profile, rectangles_profile, scans_of, spatial_profile
from .ranks import shares_profile

#: Sweep of value ranges and span lengths, in per cent of the domain.
STEPS = (0, 1, 5, 10, 20, 30, 40, 50)
PLAIN = ["vnb", "nvb", "nbv", "n_vb_z", "nv_b_z"]
BASES = ["c_luv", "c_vlu", "intersection", "pipe_value_first", "pipe_interval_first", RECTANGLES]
HILBERT = ["n_vb_h", "nv_b_h"]
ALL = [*BASES, *PLAIN, *HILBERT, SPATIAL]
#: Every combination of two or three of these; each branch of each query takes the cheapest member.
MIXED = ("n_vb_z", "nv_b_z", "nvb", "vnb")
MIXES = {"mix_" + "+".join(c): c for k in (2, 3) for c in combinations(MIXED, k)}
#: Queries of a type and step.
COUNT = 100
KINDS = ["VS", "VI", "RS", "RI"]
SCHEMA = "q_id int, q_type string, q_lo long, q_hi long, v1 long, v2 long"


def query_rows(top: int, kinds: list[str], count: int = 10, length: int | None = None, span: int | None = None, v_top: int | None = None, first: int = 0) -> list[tuple]:
    """(q_id, q_type, q_lo, q_hi, v1, v2): positions by integer arithmetic, ``length`` and ``span`` wide (1 % of the domain by default)."""
    v_top = v_top or top
    out = []
    for kind in kinds:
        size = 1 if kind[1] == "S" else max(1, length if length is not None else top // 100)
        wide = 1 if kind[0] == "V" else max(1, span if span is not None else v_top // 100)
        for i in range(1, count + 1):
            lo = 1 + (i * 7919 * 104729) % max(1, top - size)
            v = 1 + (i * 15485863 * 31) % max(1, v_top - wide)
            out.append((first + i, kind, lo, lo + size - 1, v, v + wide - 1))
    return out


def query_frame(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, SCHEMA).coalesce(1)


def query_sql(rows: list[tuple]) -> str:
    return "SELECT * FROM (VALUES " + ", ".join(f"({i}, '{k}', {a}::BIGINT, {b}::BIGINT, {c}::BIGINT, {d}::BIGINT)" for i, k, a, b, c, d in rows) + ") AS q(q_id, q_type, q_lo, q_hi, v1, v2)"


def extent(rel: DataFrame) -> tuple[int, int]:
    """Largest bound and largest value of the data, from which queries are drawn."""
    top, v_top = rel.filter("lo <= hi").agg(F.max("hi"), F.max("value")).first()
    return int(top or 1), int(v_top or 1)


def extents(rel: DataFrame, shares: list[Column | None]) -> list[tuple[int, int]]:
    """``extent`` of several shares, in one pass."""
    found = rel.filter("lo <= hi").agg(*[F.max(c if own is None else F.when(own, F.col(c))) for own in shares for c in ("hi", "value")]).first()
    return [(int(found[2 * k] or 1), int(found[2 * k + 1] or 1)) for k in range(len(shares))]


def drawn(rel: DataFrame, kinds: list[str], count: int = COUNT, steps: list[tuple[int, int]] | None = None) -> list[tuple]:
    """Queries over the extent of the data; ``steps``: per cent of the domain for length and value range, numbered on."""
    top, v_top = extent(rel)
    return [q for j, (size, wide) in enumerate(steps or [(1, 1)]) for q in query_rows(top, kinds, count, top * size // 100, v_top * wide // 100, v_top, j * count)]


def drawn_sql(kinds: list[str], count: int = COUNT, steps: list[tuple[int, int]] | None = None) -> str:
    """The same over the extent of CTE r."""
    parts = []
    for j, (size, wide) in enumerate(steps or [(1, 1)]):
        for kind in kinds:
            s = "1" if kind[1] == "S" else f"greatest(1, top * {size} // 100)"
            w = "1" if kind[0] == "V" else f"greatest(1, v_top * {wide} // 100)"
            lo, v = f"1 + (i * {7919 * 104729}) % greatest(1, top - size)", f"1 + (i * {15485863 * 31}) % greatest(1, v_top - wide)"
            sizes = f"SELECT top, v_top, CAST({s} AS BIGINT) AS size, CAST({w} AS BIGINT) AS wide FROM (SELECT CAST(max(hi) AS BIGINT) AS top, CAST(max(value) AS BIGINT) AS v_top FROM r WHERE lo <= hi) e"
            at = f"SELECT i, size, wide, {lo} AS q_lo, {v} AS v1 FROM ({sizes}) s, range(1, {count + 1}) n(i)"
            parts.append(f"SELECT CAST({j * count} + i AS INTEGER) AS q_id, '{kind}' AS q_type, q_lo, q_lo + size - 1 AS q_hi, v1, v1 + wide - 1 AS v2 FROM ({at}) p")
    return " UNION ALL ".join(parts)


def measured(rel: DataFrame, queries: list[tuple], height: int, techniques: list[str], kinds: list[str], mixes: bool = False, known: DataFrame | None = None) -> DataFrame:
    """technique, q_type, q_id, branch and measures of any techniques, with those of the mixes of layouts. ``known``: those of ``profile``, where they have been measured."""
    from ..plans.shared import cut

    parts = []
    if plain := [t for t in techniques if t not in (RECTANGLES, SPATIAL)]:
        parts.append(profile(rel, queries, height, plain, kinds) if known is None else known)
    if mixes:
        parts += [mix_pages(parts[0], n, of) for n, of in MIXES.items()]
    if RECTANGLES in techniques:
        parts.append(rectangles_profile(rel, queries))
    if SPATIAL in techniques:
        top, v_top = extent(rel)
        parts.append(spatial_profile(rel, queries, max(top, v_top).bit_length()))
    return cut(reduce(DataFrame.unionByName, [p.select("technique", "q_type", "q_id", "branch", *MEASURES) for p in parts]))


def experiment(spark: SparkSession, sf_dir: str, name: str, kinds: list[str], techniques: list[str], count: int = COUNT, steps: list[tuple[int, int]] | None = None, mixes: bool = False) -> tuple[DataFrame, list[tuple]]:
    """Measures by technique, type, query and branch of one relation, and the queries."""
    rel = relation(spark, sf_dir, name)
    rows = drawn(rel, kinds, count, steps)
    return measured(rel, rows, RELATIONS[name][2], techniques, kinds, mixes), rows


def by_query(measures: DataFrame) -> DataFrame:
    return measures.groupBy("technique", "q_type", "q_id").agg(*[F.sum(c).cast("long").alias(c) for c in MEASURES])


def figure(spark: SparkSession, sf_dir: str, name: str, kind: str, count: int = COUNT, techniques: list[str] | None = None, mixes: bool = False, steps: list[tuple[int, int]] | None = None) -> DataFrame:
    """One query type: technique, q_type, q_id and measures; with ``mixes`` those of the layouts too."""
    return by_query(experiment(spark, sf_dir, name, [kind], techniques or PLAIN, count, steps, mixes)[0])


def means(measures: DataFrame, count: int, *by: str) -> DataFrame:
    """Mean measures of ``count`` queries."""
    return measures.groupBy("technique", *by).agg(*[F.round(F.sum(c) / count, 4).alias(f"avg_{c}") for c in MEASURES])


def sweep_steps(over: str) -> list[tuple[int, int]]:
    return [(1, x) if over == "value" else (x, 1) for x in STEPS]


def sweep(spark: SparkSession, sf_dir: str, name: str, kind: str, over: str, count: int = COUNT, techniques: list[str] | None = None) -> DataFrame:
    """Mean measures by step of the value range (``over='value'``) or the span length (``over='length'``), with mixes. The queries of all steps are measured at once."""
    m = experiment(spark, sf_dir, name, [kind], techniques or PLAIN, count, sweep_steps(over), True)[0]
    step = F.get(F.array(*[F.lit(x) for x in STEPS]), F.floor((F.col("q_id") - 1) / count).cast("int"))
    return means(m.withColumn("step", step), count, "q_type", "step")


#: Shares of the relation (one row of so many), for measures by table size.
SHARES = (4, 2, 1)


def in_share(k: int) -> Column | None:
    """Every k-th order number, which is the first part of an id."""
    return None if k == 1 else F.substring_index("id", "-", 1).cast("long") % k == 0


def share_of(rel: DataFrame, k: int) -> DataFrame:
    """A smaller relation."""
    return rel if k == 1 else rel.filter(in_share(k))


def share_sql(rel_sql: str, k: int) -> str:
    return rel_sql if k == 1 else f"SELECT * FROM ({rel_sql}) y WHERE CAST(split_part(id, '-', 1) AS BIGINT) % {k} = 0"


def sizes(spark: SparkSession, sf_dir: str, name: str, kind: str, techniques: list[str], count: int = COUNT) -> DataFrame:
    """Mean measures of one query type by table size, over growing shares of a relation, which are ranked together; only orders of ids are sorted."""
    from ..plans.shared import cut

    whole, height = relation(spark, sf_dir, name), RELATIONS[name][2]
    ends = extents(whole, [in_share(k) for k in SHARES])
    queries = [query_rows(top, [kind], count, top // 100, v_top // 100, v_top) for top, v_top in ends]
    plain = [t for t in techniques if t not in (RECTANGLES, SPATIAL)]
    by_id = [t for t in plain if any(s.order == ("id",) for s in scans_of(t, kind))]
    ranked, out = cut(shares_profile(whole, [in_share(k) for k in SHARES], queries, height, plain)), []
    for j, k in enumerate(SHARES):
        rel, known = share_of(whole, k), ranked.filter(F.col("share") == j).drop("share")
        if by_id:
            known = known.unionByName(profile(rel, queries[j], height, by_id, [kind], ("id",)))
        out.append(means(measured(rel, queries[j], height, techniques, [kind], True, known), count).withColumn("share", F.lit(k)))
    return reduce(DataFrame.unionByName, out)


def load_mix(spark: SparkSession, sf_dir: str, name: str, techniques: list[str], mixes: bool = True, count: int = COUNT) -> DataFrame:
    """Equal shares of the four types: mean measures of each technique or mix."""
    return means(experiment(spark, sf_dir, name, KINDS, techniques, count, None, mixes)[0], count * len(KINDS))


def _z(x: str, y: str, bits: int = 31) -> str:
    return " + ".join(f"((({x} >> {k}) & 1) << {2 * k + 1}) + ((({y} >> {k}) & 1) << {2 * k})" for k in range(bits))


def path_sql(p: str, height: int) -> str:
    """Root path of a point as a DuckDB list."""
    return f"list_filter(list_transform(range(0, {height}), lambda k: (({p} >> (k + 1)) << (k + 1)) | (1::BIGINT << k)), lambda n: (n & -n) >= ({p} & -({p})))"


def fork_sql(lo: str = "lo", hi: str = "hi", height: int = 25) -> str:
    """Fork node in DuckDB: the highest level whose node falls into the span."""
    return f"list_max(list_transform(range(0, {height}), lambda k: CASE WHEN ({hi} >> k) << k >= {lo} THEN (({hi} >> k) << k) | (k::BIGINT << 50) ELSE 0 END)) & ((1::BIGINT << 50) - 1)"


_COUNTED = ("n_results", "candidates", "runs", "pages", "skip_pages", "cold_pages")


def _rectangles_sql(kinds: list[str]) -> list[str]:
    """CTEs that measure the packed tree of rectangles; the last is ``rect``."""
    p, types = PAGE_ENTRIES, ", ".join(f"'{k}'" for k in kinds)
    meets = "x1 <= q_hi AND x2 >= q_lo AND y1 <= v2 AND y2 >= v1"
    boxes = "min({a}) AS x1, max({b}) AS x2, min({c}) AS y1, max({d}) AS y2"
    return [
        f"s1 AS (SELECT *, (row_number() OVER (ORDER BY lo + hi, value, lo, id) - 1) // ({p} * (CAST(floor(sqrt((count(*) OVER () + {p - 1}) // {p} - 1)) AS BIGINT) + 1)) AS slab FROM r WHERE value IS NOT NULL)",
        "s2 AS (SELECT *, row_number() OVER (ORDER BY slab, value, lo, hi, id) - 1 AS pos FROM s1)",
        f"leaf AS (SELECT pos // {p} AS page, {boxes.format(a='lo', b='hi', c='value', d='value')}, count(*) AS n FROM s2 GROUP BY 1)",
        f"up AS (SELECT page // {p} AS node, {boxes.format(a='x1', b='x2', c='y1', d='y2')} FROM leaf GROUP BY 1)",
        f"met AS (SELECT q.*, page, n FROM q JOIN leaf ON {meets} WHERE q_type IN ({types}))",
        "inside AS (SELECT q_type, q_id, s2.pos, met.page, lag(s2.pos) OVER (PARTITION BY q_type, q_id ORDER BY s2.pos) AS prev FROM met JOIN s2 ON s2.pos // " + str(p) + " = met.page WHERE lo <= q_hi AND hi >= q_lo AND value BETWEEN v1 AND v2)",
        f"""rect AS (SELECT '{RECTANGLES}' AS technique, q.q_type, q.q_id, 1 AS branch, coalesce(h.n_results, 0) AS n_results, coalesce(l.candidates, 0) AS candidates, coalesce(h.runs, 0) AS runs, coalesce(l.leaves, 0) + coalesce(u.ups, 0) AS pages, coalesce(h.skip_pages, 0) AS skip_pages, coalesce(l.leaves, 0) + 2 * coalesce(u.ups, 0) AS cold_pages
  FROM q LEFT JOIN (SELECT q_type, q_id, count(*) AS leaves, sum(n) AS candidates FROM met GROUP BY ALL) l USING (q_type, q_id)
  LEFT JOIN (SELECT q_type, q_id, count(*) AS ups FROM q JOIN up ON {meets} GROUP BY ALL) u USING (q_type, q_id)
  LEFT JOIN (SELECT q_type, q_id, count(*) AS n_results, count(*) FILTER (WHERE prev IS NULL OR prev < pos - 1) AS runs, count(DISTINCT page) AS skip_pages FROM inside GROUP BY ALL) h USING (q_type, q_id) WHERE q.q_type IN ({types}))""",
    ]


def measures_sql(rel_sql: str, height: int, kinds: list[str], techniques: list[str], mixes: bool = False, count: int = COUNT, steps: list[tuple[int, int]] | None = None) -> str:
    """CTEs in SQL, the last of which, ``every``, has the rows of ``measured``: row numbers as positions, pages by integer division, islands by lag."""
    ctes = [f"r AS MATERIALIZED (SELECT id, lo, hi, value, {fork_sql('lo', 'hi', height)} AS node FROM ({rel_sql}) x WHERE lo <= hi)"]
    lists = f"list_filter({path_sql('q_lo', height)}, lambda n: n < q_lo) AS left_nodes, list_filter({path_sql('q_hi', height)}, lambda n: n > q_hi) AS right_nodes"
    ctes.append(f"q AS MATERIALIZED (SELECT *, {lists} FROM ({drawn_sql(kinds, count, steps)}) y)")
    reach, levels = PAGE_ENTRIES, "CASE"
    for k in range(1, 7):
        levels, reach = f"{levels} WHEN n <= {reach} THEN {k}", reach * PAGE_ENTRIES
    ctes.append(f"d AS (SELECT {levels} ELSE 7 END AS levels FROM (SELECT count(*) AS n FROM r) c)")
    reads, base, known = [], [], set()
    for t in techniques:
        if t == RECTANGLES:
            continue
        layout = LAYOUTS.get(t)
        for kind in kinds:
            for s in scans_of(t, kind):
                name = f"e_{t if layout is not None and layout.merged else '_'.join(s.order)}_{s.tree}"
                if name not in known:
                    known.add(name)
                    bound = "" if s.tree == "both" else f", {s.tree} AS bound"
                    inner = f"SELECT id, value, lo, hi, node{bound} FROM r"
                    if layout is not None and layout.merged:
                        inner = f"SELECT *, {_z(*layout.merged)} AS key FROM ({inner}) k"
                    keys = [*s.order, *(["id"] if "id" not in s.order else [])]
                    ctes.append(f"{name} AS MATERIALIZED (SELECT *, row_number() OVER (ORDER BY {', '.join(keys)}) - 1 AS pos FROM ({inner}) k)")
                of = f"'{t}' AS technique, q.q_type, q.q_id, {s.branch} AS branch"
                if s.nodes:  # an equality on the node first, as a join can use it
                    probed = f"(SELECT *, unnest({s.nodes}_nodes) AS own FROM q) q ON e.node = q.own AND q.q_type = '{kind}' AND {s.sql('probe')}"
                else:
                    probed = f"q ON q.q_type = '{kind}' AND {s.sql('probe')}"
                reads.append(f"SELECT {of}, e.pos, ({s.sql('match')}) AS hit FROM {name} e JOIN {probed}")
                base.append(f"SELECT {of}, {f'len(q.{s.nodes}_nodes)' if s.nodes else 1} * d.levels AS descents FROM q, d WHERE q.q_type = '{kind}'")
    by = "technique, q_type, q_id, branch"
    ctes.append("m AS (" + " UNION ALL ".join(reads) + ")")
    ctes.append(f"a AS (SELECT {by}, count(*) FILTER (WHERE hit) AS n_results, count(*) AS candidates, count(DISTINCT pos // {PAGE_ENTRIES}) AS pages, count(DISTINCT pos // {PAGE_ENTRIES}) FILTER (WHERE hit) AS skip_pages FROM m GROUP BY ALL)")
    ctes.append(f"i AS (SELECT {by}, count(*) FILTER (WHERE prev IS NULL OR prev < pos - 1) AS runs FROM (SELECT *, lag(pos) OVER (PARTITION BY {by} ORDER BY pos) AS prev FROM m WHERE hit) x GROUP BY ALL)")
    cells = ", ".join(f"coalesce({c}, 0) AS {c}" for c in _COUNTED[:-1])
    ctes.append("base AS (" + " UNION ALL ".join(base) + ")")
    ctes.append(f"b AS (SELECT {by}, {cells}, coalesce(pages, 0) + descents AS cold_pages FROM base LEFT JOIN a USING ({by}) LEFT JOIN i USING ({by}))")
    parts = [f"SELECT {by}, {', '.join(_COUNTED)} FROM b"]
    for n, of in MIXES.items() if mixes else ():
        own = ", ".join(f"arg_min({c}, lpad(CAST(pages AS VARCHAR), 12, '0') || technique) AS {c}" for c in _COUNTED)
        parts.append(f"SELECT '{n}', q_type, q_id, branch, {own} FROM b WHERE technique IN ({', '.join(repr(x) for x in of)}) GROUP BY ALL")
    if RECTANGLES in techniques:
        ctes += _rectangles_sql(kinds)
        parts.append(f"SELECT {by}, {', '.join(_COUNTED)} FROM rect")
    return "WITH " + ",\n".join(ctes) + ",\nevery AS (" + " UNION ALL ".join(parts) + ")"


def figure_sql(rel_sql: str, height: int, kind: str, techniques: list[str], mixes: bool = False, count: int = COUNT, steps: list[tuple[int, int]] | None = None) -> str:
    """``figure`` in SQL."""
    sums = ", ".join(f"CAST(sum({c}) AS BIGINT) AS {c}" for c in _COUNTED)
    return f"{measures_sql(rel_sql, height, [kind], techniques, mixes, count, steps)}\nSELECT technique, q_type, q_id, {sums} FROM every GROUP BY ALL"


def _means_sql(count: int) -> str:
    return ", ".join(f"round(sum({c}) / {count}, 4) AS avg_{c}" for c in _COUNTED)


def sweep_sql(rel_sql: str, height: int, kind: str, over: str, techniques: list[str] | None = None, count: int = COUNT) -> str:
    """``sweep`` in SQL."""
    body = measures_sql(rel_sql, height, [kind], techniques or PLAIN, True, count, sweep_steps(over))
    return f"{body}\nSELECT technique, q_type, CAST([{', '.join(map(str, STEPS))}][(q_id - 1) // {count} + 1] AS INTEGER) AS step, {_means_sql(count)} FROM every GROUP BY 1, 2, 3"


def sizes_sql(rel_sql: str, height: int, kind: str, techniques: list[str], count: int = COUNT) -> str:
    """``sizes`` in SQL."""
    return " UNION ALL ".join(f"SELECT * FROM ({measures_sql(share_sql(rel_sql, k), height, [kind], techniques, True, count)}\nSELECT technique, {_means_sql(count)}, {k} AS share FROM every GROUP BY technique) s{k}" for k in SHARES)


def load_mix_sql(rel_sql: str, height: int, techniques: list[str], count: int = COUNT) -> str:
    """``load_mix`` in SQL."""
    return f"{measures_sql(rel_sql, height, KINDS, techniques, True, count)}\nSELECT technique, {_means_sql(count * len(KINDS))} FROM every GROUP BY technique"
