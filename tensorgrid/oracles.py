"""Hand-written DuckDB SQL for the queries of the tensor engine.

Pieces that several statements share (tensor definitions, numbering, permuted
prefix sums, chunk edges) are written once as text and put together here.
"""

from __future__ import annotations

_MONTH = "CAST(date_trunc('month', l_shipdate) AS DATE)"
_SALES = "lineitem JOIN orders ON l_orderkey = o_orderkey"
_WORDS = "regexp_extract_all(lower(text), '([a-z]+)', 1)"


def _uniform(d0: str, d1: str, d2: str) -> str:
    cols = []
    for n, ((a, b, p), d) in enumerate(zip(((1664525, 1013904223, 2147483629), (22695477, 12345, 2147483587), (69069, 362437, 2147483579)), (d0, d1, d2), strict=True)):
        cols.append(f"CAST((((id % 1048576) * {a} + (id // 1048576) * {a} + {b}) % {p}) % ({d}) AS BIGINT) AS k{n}")
    return f"SELECT k0, k1, k2, CAST(count(*) AS DOUBLE) AS val FROM (SELECT {', '.join(cols)} FROM (SELECT unnest(range(n)) AS id, greatest(4, n // 30) AS d FROM (SELECT count(*) AS n FROM lineitem))) GROUP BY ALL"


COO = {
    "longmode": f"SELECT l_orderkey AS k0, l_suppkey AS k1, {_MONTH} AS k2, CAST(sum(l_quantity) AS DOUBLE) AS val FROM lineitem GROUP BY ALL",
    "purchase": f"SELECT o_custkey AS k0, l_partkey AS k1, {_MONTH} AS k2, CAST(sum(l_quantity) AS DOUBLE) AS val FROM {_SALES} GROUP BY ALL",
    "purchase4": f"SELECT o_custkey AS k0, l_partkey AS k1, l_suppkey AS k2, {_MONTH} AS k3, CAST(sum(l_quantity) AS DOUBLE) AS val FROM {_SALES} GROUP BY ALL",
    "purchase5": f"SELECT o_custkey AS k0, l_partkey AS k1, l_suppkey AS k2, {_MONTH} AS k3, l_returnflag AS k4, CAST(sum(l_quantity) AS DOUBLE) AS val FROM {_SALES} GROUP BY ALL",
    "tag": f"SELECT o_custkey AS k0, l_suppkey AS k1, l_partkey AS k2, CAST(count(*) AS DOUBLE) AS val FROM {_SALES} GROUP BY ALL",
    "brand": f"SELECT o_custkey AS k0, p_brand AS k1, p_type AS k2, CAST(sum(l_quantity) AS DOUBLE) AS val FROM {_SALES} JOIN part ON l_partkey = p_partkey GROUP BY ALL",
    "trigram": f"SELECT k0, k1, k2, CAST(count(*) AS DOUBLE) AS val FROM (SELECT w[j] AS k0, w[j + 1] AS k1, w[j + 2] AS k2 FROM (SELECT w, unnest(range(1, len(w) - 1)) AS j FROM (SELECT {_WORDS} AS w FROM documents WHERE lang = 'en'))) GROUP BY ALL",
    "review": f"SELECT k0, k1, k2, CAST(count(*) AS DOUBLE) AS val FROM (SELECT source AS k0, doc_id AS k1, unnest({_WORDS}) AS k2 FROM documents WHERE lang = 'en') GROUP BY ALL",
    "dialog": f"SELECT k0, k1, k2, CAST(count(*) AS DOUBLE) AS val FROM (SELECT conv_id AS k0, turn AS k1, unnest({_WORDS}) AS k2 FROM conversations) GROUP BY ALL",
    "activity": "SELECT user_id AS k0, event_type AS k1, CAST(ts AS DATE) AS k2, CAST(count(*) AS DOUBLE) AS val FROM events GROUP BY ALL",
    "jsonkey": "SELECT user_id AS k0, CAST(json_extract(props, '$.k') AS INTEGER) AS k1, CAST(date_trunc('hour', ts) AS TIMESTAMP) AS k2, CAST(count(*) AS DOUBLE) AS val FROM events GROUP BY ALL",
    "embedding": "SELECT vec_id AS k0, CAST(j AS INTEGER) AS k1, CAST(embedding[j + 1] AS DOUBLE) AS val FROM (SELECT vec_id, embedding, unnest(range(0, len(embedding))) AS j FROM embeddings) WHERE embedding[j + 1] <> 0",
    "ucube": _uniform("d", "d", "d"),
    "ulong": _uniform("d * 5 // 2", "d // 4", "d // 4"),
}


def _encoded(name: str = "purchase", modes: int = 3) -> str:
    """CTEs coo and x(i0 .., val): labels numbered in their order."""
    cols = ", ".join(f"dense_rank() OVER (ORDER BY k{n}) - 1 AS i{n}" for n in range(modes))
    return f"coo AS ({COO[name]}), x AS MATERIALIZED (SELECT {cols}, val FROM coo)"


def _entry(mode: int, idx: str, comp: int, bits: int = 10) -> str:
    """Lattice entry as text."""
    return f"CAST((({idx} % 1048576) * {7919 + 104729 * comp} + {15485863 * mode + 32452843 * comp}) % {1 << bits} + 1 AS DOUBLE) / {float(1 << bits)}"


def _mttkrp(tensor: str, mode: int, rank: int, modes: int = 3, bits: int = 10) -> str:
    others = [n for n in range(modes) if n != mode]
    sums = ", ".join(f"sum(val * {' * '.join('(' + _entry(n, f'i{n}', k, bits) + ')' for n in others)}) AS f{k}" for k in range(rank))
    return f"WITH {_encoded(tensor, modes)} SELECT i{mode} AS idx, {sums} FROM x GROUP BY i{mode}"


def _factor_rows(mode: int, rank: int) -> str:
    cols = ", ".join(f"{_entry(mode, 'idx', k)} AS f{k}" for k in range(rank))
    return f"SELECT idx, {cols} FROM (SELECT unnest(range(d)) AS idx FROM dim{mode})"


_DIMS = ", ".join(f"dim{n} AS (SELECT max(i{n}) + 1 AS d FROM x)" for n in range(3))


def _gram(mode: int, rank: int) -> str:
    parts = [f"SELECT {r} AS r, {c} AS c, sum(f{r} * f{c}) AS val FROM a{mode}" for r in range(rank) for c in range(rank)]
    return " UNION ALL ".join(parts)


def _factors(rank: int) -> str:
    return ", ".join(f"a{n} AS MATERIALIZED ({_factor_rows(n, rank)})" for n in range(3))


def _long(rank: int) -> str:
    """(mode, idx, comp, val) of lattice factors."""
    return " UNION ALL ".join(f"SELECT {n} AS mode, idx, {k} AS comp, {_entry(n, 'idx', k)} AS val FROM (SELECT unnest(range(d)) AS idx FROM dim{n})" for n in range(3) for k in range(rank))


def _position(mode: int) -> str:
    """(idx, pos) of a mode under the hashed order."""
    return f"SELECT idx, row_number() OVER (ORDER BY md5('7:{mode}:' || idx)) - 1 AS pos FROM (SELECT unnest(range(d)) AS idx FROM dim{mode})"


def _edges(mode: int, q: int, rule: str = "fixed") -> str:
    """CTEs pos, pre and e of a mode: positions, counts below each position, greedy chunk begins under a rule for targets."""
    below, total = f"(SELECT c FROM pre{mode} WHERE b = lo)", f"(SELECT max(c) FROM pre{mode})"
    goal = {"fixed": f"{below} + {total} / {float(q)}", "remaining": f"{below} + ({total} - {below}) / CAST({q} - k AS DOUBLE)", "cumulative": f"{total} * (k + 1) / {float(q)}"}[rule]
    return f"""pos{mode} AS MATERIALIZED ({_position(mode)}),
        hist{mode} AS MATERIALIZED (SELECT pos, count(val) AS cnt FROM pos{mode} LEFT JOIN x ON i{mode} = idx GROUP BY pos),
        pre{mode} AS MATERIALIZED (SELECT 0 AS b, CAST(0 AS BIGINT) AS c UNION ALL SELECT pos + 1, CAST(sum(cnt) OVER (ORDER BY pos) AS BIGINT) FROM hist{mode}),
        e{mode} AS (SELECT 0 AS k, CAST(0 AS BIGINT) AS lo
                    UNION ALL
                    SELECT k + 1, least(greatest(CASE WHEN hi - 1 > lo AND abs((SELECT c FROM pre{mode} WHERE b = hi) - goal) > abs((SELECT c FROM pre{mode} WHERE b = hi - 1) - goal) THEN hi - 1 ELSE hi END, lo),
                                        (SELECT d FROM dim{mode}) - ({q} - k - 1))
                    FROM (SELECT k, lo, goal, greatest(lo + 1, (SELECT min(b) FROM pre{mode} WHERE c >= goal)) AS hi
                          FROM (SELECT k, lo, {goal} AS goal FROM e{mode} WHERE k < {q} - 1)))"""


def _chunk(mode: int) -> str:
    """(idx, pos, chunk) of a mode."""
    return f"c{mode} AS MATERIALIZED (SELECT idx, pos, (SELECT count(*) FROM e{mode} WHERE k > 0 AND lo <= pos) AS chunk FROM pos{mode})"


_GRID = f"""WITH RECURSIVE {_encoded()}, {_DIMS}, {_edges(0, 2)}, {_edges(1, 4)}, pos2 AS ({_position(2)}),
    {_chunk(0)}, {_chunk(1)}, c2 AS (SELECT idx, pos, CAST(0 AS BIGINT) AS chunk FROM pos2),
    g AS MATERIALIZED (SELECT i0, i1, i2, val, CAST(p.chunk * 4 + q.chunk AS INTEGER) AS cell FROM x JOIN c0 p ON p.idx = i0 JOIN c1 q ON q.idx = i1),
    needs AS MATERIALIZED (SELECT DISTINCT mode, idx, cell FROM (SELECT 0 AS mode, i0 AS idx, cell FROM g UNION ALL SELECT 1, i1, cell FROM g UNION ALL SELECT 2, i2, cell FROM g)),
    owned AS MATERIALIZED (SELECT mode, idx, min(cell) AS owner FROM needs GROUP BY ALL),
    moved AS (SELECT n.mode, n.idx, n.cell, owner FROM needs n JOIN owned o ON o.mode = n.mode AND o.idx = n.idx WHERE n.cell <> owner)"""

def _slab(q: int) -> str:
    return f"""WITH RECURSIVE {_encoded()}, {_DIMS}, {_edges(0, q)}, {_edges(1, q)}, {_edges(2, q)}, {_chunk(0)}, {_chunk(1)}, {_chunk(2)},
    s AS MATERIALIZED (SELECT i0, i1, i2, val, CAST(a.chunk AS INTEGER) AS s0, CAST(b.chunk AS INTEGER) AS s1, CAST(c.chunk AS INTEGER) AS s2 FROM x JOIN c0 a ON a.idx = i0 JOIN c1 b ON b.idx = i1 JOIN c2 c ON c.idx = i2),
    seen AS MATERIALIZED (SELECT DISTINCT * FROM (
        SELECT 0 AS view, 1 AS mode, i1 AS idx, s0 AS cell, s1 AS owner FROM s UNION ALL SELECT 0, 2, i2, s0, s2 FROM s UNION ALL
        SELECT 1, 0, i0, s1, s0 FROM s UNION ALL SELECT 1, 2, i2, s1, s2 FROM s UNION ALL
        SELECT 2, 0, i0, s2, s0 FROM s UNION ALL SELECT 2, 1, i1, s2, s1 FROM s)),
    once AS (SELECT DISTINCT mode, idx, cell, owner FROM seen)"""


_SLAB = _slab(4)

_SCATTER = f"""WITH {_encoded()},
    g AS MATERIALIZED (SELECT i0, i1, i2, val, CAST(((i0 % 1048576 * 7919 + i1 % 1048576 * 104729 + i2 % 1048576 * 1299709 + 12345) // 64) % 8 AS INTEGER) AS cell FROM x),
    needs AS MATERIALIZED (SELECT DISTINCT mode, idx, cell FROM (SELECT 0 AS mode, i0 AS idx, cell FROM g UNION ALL SELECT 1, i1, cell FROM g UNION ALL SELECT 2, i2, cell FROM g)),
    owned AS MATERIALIZED (SELECT mode, idx, min(cell) AS owner FROM needs GROUP BY ALL),
    moved AS (SELECT n.mode, n.idx, n.cell, owner FROM needs n JOIN owned o ON o.mode = n.mode AND o.idx = n.idx WHERE n.cell <> owner)"""


def _volume(rows: str, cells: int, times: int) -> str:
    return f"SELECT CAST(c AS INTEGER) AS cell, CAST({times} * ((SELECT count(*) FROM {rows} WHERE cell = c AND cell <> owner) + (SELECT count(*) FROM {rows} WHERE owner = c AND cell <> owner)) AS BIGINT) AS rows FROM (SELECT unnest(range({cells})) AS c)"


def _als_parts(rank: int, iterations: int) -> tuple[list[str], list[str]]:
    """Alternating least squares on the brand tensor for rank 1 or 2, the small system solved in closed form."""
    parts = [_encoded("brand"), _DIMS, *(f"a{n}_0 AS MATERIALIZED ({_factor_rows(n, rank)})" for n in range(3))]
    now = [f"a{n}_0" for n in range(3)]
    ks = range(rank)
    for it in range(1, iterations + 1):
        for n in range(3):
            o, q = (m for m in range(3) if m != n)
            tag = f"{n}_{it}"
            sums = ", ".join(f"sum(val * p.f{k} * r.f{k}) AS f{k}" for k in ks)
            parts.append(f"h{tag} AS MATERIALIZED (SELECT i{n} AS idx, {sums} FROM x JOIN {now[o]} p ON p.idx = i{o} JOIN {now[q]} r ON r.idx = i{q} GROUP BY i{n})")
            gram = lambda t: ", ".join(f"sum(f{a} * f{b}) AS g{a}{b}" for a in ks for b in ks if a <= b)
            parts.append(f"m{tag} AS MATERIALIZED (SELECT " + ", ".join(f"p.g{a}{b} * r.g{a}{b} AS m{a}{b}" for a in ks for b in ks if a <= b) + f" FROM (SELECT {gram(0)} FROM {now[o]}) p, (SELECT {gram(0)} FROM {now[q]}) r)")
            if rank == 1:
                solved = "f0 / m00 AS f0"
            else:
                solved = "(f0 * m11 - f1 * m01) / (m00 * m11 - m01 * m01) AS f0, (f1 * m00 - f0 * m01) / (m00 * m11 - m01 * m01) AS f1"
            parts.append(f"u{tag} AS MATERIALIZED (SELECT idx, {solved} FROM h{tag}, m{tag})")
            parts.append(f"l{tag} AS MATERIALIZED (SELECT " + ", ".join(f"sqrt(sum(f{k} * f{k})) AS l{k}" for k in ks) + f" FROM u{tag})")
            parts.append(f"a{tag} AS MATERIALIZED (SELECT idx, " + ", ".join(f"f{k} / l{k} AS f{k}" for k in ks) + f" FROM u{tag}, l{tag})")
            now[n] = f"a{tag}"
    return parts, now


def _als(rank: int, iterations: int) -> str:
    parts, now = _als_parts(rank, iterations)
    ks = range(rank)
    rows = [f"SELECT {n} AS mode, idx, {k} AS comp, round(f{k}, 5) + 0.0 AS val FROM {now[n]}" for n in range(3) for k in ks]
    rows += [f"SELECT -1, 0, {k}, round(l{k}, 3) FROM l2_{iterations}" for k in ks]
    return f"WITH {', '.join(parts)} " + " UNION ALL ".join(rows)


def _fit_trace(iterations: int) -> str:
    """Fits of the rank-one iterations: what the last solved mode explains is the square of its column's length."""
    parts, _ = _als_parts(1, iterations)
    fits = " UNION ALL ".join(f"SELECT {it} AS iter, 1 - sqrt(greatest(0, n - l0 * l0)) / sqrt(n) AS fit FROM l2_{it}, (SELECT sum(val * val) AS n FROM x)" for it in range(1, iterations + 1))
    return f"WITH {', '.join(parts)}, t AS ({fits}) SELECT iter, round(fit, 6) AS fit, round(fit - lag(fit) OVER (ORDER BY iter), 6) AS delta FROM t"


def _kcore(rounds: int, least: int = 5) -> str:
    """The support filter on all three modes, ``rounds`` times over (more rounds than the data need change nothing)."""
    parts = [f"c0 AS MATERIALIZED ({COO['review']})"]
    for r in range(rounds):
        often = " AND ".join(f"k{n} IN (SELECT k{n} FROM c{r} GROUP BY k{n} HAVING count(*) >= {least})" for n in range(3))
        parts.append(f"c{r + 1} AS MATERIALIZED (SELECT * FROM c{r} WHERE {often})")
    return f"WITH {', '.join(parts)} SELECT * FROM c{rounds}"


def _edge_rows(rule: str) -> str:
    return f"WITH RECURSIVE {_encoded()}, {_DIMS}, {_edges(0, 6, rule)} SELECT k AS chunk, lo, hi, (SELECT c FROM pre0 WHERE b = hi) - (SELECT c FROM pre0 WHERE b = lo) AS cnt FROM (SELECT k, lo, coalesce(lead(lo) OVER (ORDER BY k), (SELECT d FROM dim0)) AS hi FROM e0)"


_DIM_LIST = [("film", (480000, 18000, 2000)), ("tag", (532000, 17000000, 3000000)), ("triple", (3000000, 2000000, 25000000)), ("review", (5000000, 18000000, 2000000)), ("ucube", (20000000, 20000000, 20000000)), ("ulong", (50000000, 5000000, 5000000))]
_PAPER = "(VALUES " + ", ".join(f"('{k}', {n}, {d})" for k, dims in _DIM_LIST for n, d in enumerate(dims)) + ") t(tensor, mode, d)"
_BRAND = f"WITH {_encoded('brand')}"
_ACT = f"WITH {_encoded('activity')}, {_DIMS}, f AS ({_long(3)})"
_SPLIT = "CAST(('0x' || substr(md5('3:' || i0 || ':' || i1 || ':' || i2), 1, 8)) AS BIGINT) < 858993459"

ORACLES: dict[str, str] = {f"coo_{k}": v for k, v in COO.items()}
ORACLES |= {
    "mode_dictionary": f"WITH {_encoded()} " + " UNION ALL ".join(f"SELECT DISTINCT {n} AS mode, CAST(k{n} AS VARCHAR) AS label, dense_rank() OVER (ORDER BY k{n}) - 1 AS idx FROM coo" for n in range(3)),
    "encoded_coo": f"WITH {_encoded()} SELECT * FROM x",
    "refold_round_trip": f"WITH {_encoded()} SELECT * FROM x",
    "fiber_counts": f"WITH {_encoded()} SELECT i0, i1, count(*) AS length FROM x GROUP BY ALL",
    "slice_select": f"WITH {_encoded()} SELECT i0, i1, val FROM x WHERE i2 = 3",
    "compact_modes": f"WITH {_encoded('tag')}, y AS (SELECT * FROM x WHERE i0 % 3 = 0) SELECT dense_rank() OVER (ORDER BY i0) - 1 AS i0, dense_rank() OVER (ORDER BY i1) - 1 AS i1, dense_rank() OVER (ORDER BY i2) - 1 AS i2, val FROM y",
    "kcore_once": _kcore(1),
    "kcore_fixpoint": _kcore(24),
    "delta_fit_lag": _fit_trace(3),
    "chunk_edges_greedy": _edge_rows("fixed"),
    "chunk_edges_remaining": _edge_rows("remaining"),
    "chunk_edges_cumulative": _edge_rows("cumulative"),
    "sql_stem": "SELECT * FROM (VALUES ('caresses', 'caress'), ('relational', 'relat'), ('hopping', 'hop'), ('sky', 'sky'), ('happily', 'happili')) t(word, stem)",
    "slice_percentiles_approx": f"WITH {_encoded()}, h AS (SELECT count(*) AS cnt FROM x GROUP BY i0) SELECT " + ", ".join(f"quantile_disc(cnt, {q / 100}) AS p{q}" for q in (25, 50, 75, 99)) + " FROM h",
    "permute_positions": f"WITH {_encoded()}, {_DIMS} {_position(1)}",
    "norm_sq": f"WITH {_encoded()} SELECT sum(val * val) AS norm_sq FROM x",
    "hadamard": "SELECT idx, " + ", ".join(f"({_entry(0, 'idx', k)}) * ({_entry(1, 'idx', k)}) AS f{k}" for k in range(3)) + " FROM (SELECT unnest(range(500)) AS idx)",
    "khatri_rao_small": "SELECT a * 30 + b AS idx, " + ", ".join(f"({_entry(0, 'a', k)}) * ({_entry(1, 'b', k)}) AS f{k}" for k in range(3)) + " FROM (SELECT unnest(range(40)) AS a), (SELECT unnest(range(30)) AS b)",
    "gram": f"WITH {_encoded()}, {_DIMS}, {_factors(4)} " + " UNION ALL ".join(f"SELECT {n} AS mode, r, c, val FROM ({_gram(n, 4)})" for n in range(3)),
    "gram_blocks": f"WITH {_encoded()}, {_DIMS}, a0 AS MATERIALIZED ({_factor_rows(0, 16)}) {_gram(0, 16)}",
    "normal_matrix": f"WITH {_encoded()}, {_DIMS}, {_factors(4)} SELECT p.r, p.c, p.val * q.val AS val FROM ({_gram(1, 4)}) p JOIN ({_gram(2, 4)}) q ON p.r = q.r AND p.c = q.c",
    "mttkrp_broadcast": _mttkrp("purchase", 0, 4),
    "mttkrp_merge": _mttkrp("purchase", 0, 4),
    "mttkrp_cell": _mttkrp("purchase", 0, 4),
    "mttkrp_fiber": _mttkrp("purchase", 0, 4),
    "mttkrp_slab": _mttkrp("purchase", 1, 4),
    "mttkrp_replica": _mttkrp("purchase", 2, 4),
    "message_pattern": f"{_GRID} SELECT mode, owner, cell, count(*) AS rows FROM moved GROUP BY ALL",
    "mttkrp_4mode": _mttkrp("purchase4", 0, 2, 4, 7),
    "mttkrp_explicit": _mttkrp("activity", 0, 3),
    "mttkrp_componentwise": f"{_ACT} SELECT i0 AS idx, b.comp, sum(x.val * b.val * c.val) AS val FROM x JOIN f b ON b.mode = 1 AND b.idx = i1 JOIN f c ON c.mode = 2 AND c.idx = i2 AND c.comp = b.comp GROUP BY ALL",
    "sql_mttkrp": f"{_ACT} SELECT i0 AS idx, b.comp, sum(x.val * b.val * c.val) AS val FROM x JOIN f b ON b.mode = 1 AND b.idx = i1 JOIN f c ON c.mode = 2 AND c.idx = i2 AND c.comp = b.comp GROUP BY ALL",
    "factor_unpivot": f"{_ACT} SELECT * FROM f",
    "inner_direct": f"WITH {_encoded()} SELECT sum(val * (" + " + ".join(" * ".join(f"({_entry(n, f'i{n}', k, 7)})" for n in range(3)) for k in range(4)) + ")) AS inner_xz FROM x",
    "model_norm_sq": f"WITH {_encoded()}, {_DIMS}, {_factors(4)} SELECT round(sum(p.val * q.val * s.val), 2) AS norm_z_sq FROM ({_gram(0, 4)}) p JOIN ({_gram(1, 4)}) q ON p.r = q.r AND p.c = q.c JOIN ({_gram(2, 4)}) s ON p.r = s.r AND p.c = s.c",
    "residual_init": f"WITH {_encoded()}, {_DIMS}, {_factors(4)} SELECT round(sqrt((SELECT sum(val * val) FROM x) + (SELECT sum(p.val * q.val * s.val) FROM ({_gram(0, 4)}) p JOIN ({_gram(1, 4)}) q ON p.r = q.r AND p.c = q.c JOIN ({_gram(2, 4)}) s ON p.r = s.r AND p.c = s.c) - 2 * (SELECT sum(val * (" + " + ".join(" * ".join(f"({_entry(n, f'i{n}', k)})" for n in range(3)) for k in range(4)) + ")) FROM x)), 3) AS residual",
    "reconstruct_entries": f"WITH {_encoded()} SELECT i0, i1, i2, " + " + ".join(" * ".join(f"({_entry(n, f'i{n}', k)})" for n in range(3)) for k in range(4)) + " AS est FROM x",
    "normalize_columns": f"WITH {_encoded()}, {_DIMS}, {_factors(4)} SELECT idx, " + ", ".join(f"round(f{k} / (SELECT sqrt(sum(f{k} * f{k})) FROM a0), 8) AS f{k}" for k in range(4)) + " FROM a0",
    "als_rank1_iter1": _als(1, 1),
    "als_rank1_iter3": _als(1, 3),
    "als_rank2_iter2": _als(2, 2),
    "grid_shape_paper_dims": "WITH RECURSIVE t AS (SELECT tensor, list(d ORDER BY mode) AS d FROM " + _PAPER + " GROUP BY tensor), s AS (SELECT tensor, p, d, 1 AS q0, 1 AS q1, 1 AS q2, p AS left_over FROM t, (VALUES (16), (128)) v(p) UNION ALL SELECT tensor, p, d, CASE WHEN d[1] / q0 >= d[2] / q1 AND d[1] / q0 >= d[3] / q2 THEN q0 * 2 ELSE q0 END, CASE WHEN d[2] / q1 > d[1] / q0 AND d[2] / q1 >= d[3] / q2 THEN q1 * 2 ELSE q1 END, CASE WHEN d[3] / q2 > d[1] / q0 AND d[3] / q2 > d[2] / q1 THEN q2 * 2 ELSE q2 END, left_over // 2 FROM s WHERE left_over > 1) SELECT tensor, p, q0 || 'x' || q1 || 'x' || q2 AS shape FROM s WHERE left_over = 1",
    "grid_shape_trace": f"WITH RECURSIVE {_encoded()}, {_DIMS}, dd AS MATERIALIZED (SELECT dim0.d AS d0, dim1.d AS d1, dim2.d AS d2 FROM dim0, dim1, dim2), s AS (SELECT 0 AS step, -1 AS mode, 1 AS q0, 1 AS q1, 1 AS q2 UNION ALL SELECT step + 1, m, CASE WHEN m = 0 THEN q0 * 2 ELSE q0 END, CASE WHEN m = 1 THEN q1 * 2 ELSE q1 END, CASE WHEN m = 2 THEN q2 * 2 ELSE q2 END FROM (SELECT step, q0, q1, q2, CASE WHEN d0 / q0 >= d1 / q1 AND d0 / q0 >= d2 / q2 THEN 0 WHEN d1 / q1 >= d2 / q2 THEN 1 ELSE 2 END AS m FROM s, dd WHERE step < 4)) SELECT step, 2 AS prime, mode, q0 || 'x' || q1 || 'x' || q2 AS shape FROM s WHERE step > 0",
    "chunk_edges_uniform": f"WITH {_encoded()}, {_DIMS}, pos0 AS ({_position(0)}), hist AS (SELECT pos, count(val) AS cnt FROM pos0 LEFT JOIN x ON i0 = idx GROUP BY pos), e AS (SELECT k, k * d // 6 AS lo, (k + 1) * d // 6 AS hi FROM dim0, (SELECT CAST(unnest(range(6)) AS INTEGER) AS k)) SELECT k AS chunk, lo, hi, CAST((SELECT sum(cnt) FROM hist WHERE pos >= lo AND pos < hi) AS BIGINT) AS cnt FROM e",
    "grid_cells": f"{_GRID} SELECT * FROM g",
    "row_needs": f"{_GRID} SELECT * FROM needs",
    "row_connectivity": f"{_GRID} SELECT mode, idx, count(*) AS connectivity FROM needs GROUP BY ALL",
    "owners_min": f"{_GRID} SELECT * FROM owned",
    "owners_hash": f"{_GRID} SELECT mode, idx, arg_min(cell, md5('7:' || mode || ':' || idx || ':' || cell)) AS owner FROM needs GROUP BY ALL",
    "owners_block": f"""{_GRID}, r AS (SELECT mode, idx, chunk, row_number() OVER (PARTITION BY mode, chunk ORDER BY pos) - 1 AS place, count(*) OVER (PARTITION BY mode, chunk) AS many
        FROM (SELECT 0 AS mode, * FROM c0 UNION ALL SELECT 1, * FROM c1 UNION ALL SELECT 2, * FROM c2))
        SELECT mode, idx, CAST(CASE mode WHEN 0 THEN chunk * 4 + place * 4 // many WHEN 1 THEN (place * 2 // many) * 4 + chunk ELSE place * 8 // many END AS INTEGER) AS owner FROM r""",
    "relabel_rows": f"{_GRID} SELECT mode, idx, owner, row_number() OVER (PARTITION BY mode ORDER BY owner, idx) - 1 AS new_idx FROM owned",
    "slab_cells": f"{_SLAB} SELECT i0, i1, i2, val, s0 AS cell FROM s",
    "scatter_random_cells": f"{_SCATTER} SELECT * FROM g",
    "load_imbalance_grid": f"{_GRID} SELECT 'grid' AS layout, 8 AS p, max(n) AS max_nnz, sum(n) / 8.0 AS mean_nnz, max(n) / (sum(n) / 8.0) AS imbalance FROM (SELECT count(*) AS n FROM g GROUP BY cell)",
    "load_imbalance_slab": f"{_SLAB} " + " UNION ALL ".join(f"SELECT 'slab' AS layout, 4 AS p, {n} AS mode, max(n) AS max_nnz, sum(n) / 4.0 AS mean_nnz, max(n) / (sum(n) / 4.0) AS imbalance FROM (SELECT count(*) AS n FROM s GROUP BY s{n})" for n in range(3)),
    "load_imbalance_scatter": f"{_SCATTER} SELECT 'scatter' AS layout, 8 AS p, max(n) AS max_nnz, sum(n) / 8.0 AS mean_nnz, max(n) / (sum(n) / 8.0) AS imbalance FROM (SELECT count(*) AS n FROM g GROUP BY cell)",
    "comm_volume_grid": f"{_GRID} {_volume('moved', 8, 2)}",
    "comm_volume_scatter": f"{_SCATTER} {_volume('moved', 8, 2)}",
    "comm_volume_slab_union": f"{_SLAB} {_volume('once', 4, 1)}",
    "comm_volume_slab_view": f"{_SLAB} {_volume('seen', 4, 1)}",
    "comm_bound": f"WITH {_encoded()}, {_DIMS}, t AS (SELECT dim0.d + dim1.d + dim2.d AS s FROM dim0, dim1, dim2) SELECT p, 2 * s - s / CAST(p AS DOUBLE) AS bound FROM t, (VALUES (1), (8), (16), (64)) v(p)",
    "comm_model_eq4": f"SELECT tensor, mode, p, round(d * 16.0 / p * (pow(p, 2.0 / 3.0) - 1), 1) AS words FROM {_PAPER}, (VALUES (16), (64), (128)) v(p)",
    "comm_model_eq5": f"SELECT tensor, mode, p, round(CAST(d AS DOUBLE) * 16.0 / p * (p - 1), 1) AS words FROM {_PAPER}, (VALUES (16), (64), (128)) v(p)",
    "storage_bytes": f"WITH {_encoded()} SELECT count(*) * 32 AS bytes FROM x",
    "factor_memory": f"{_GRID}, held AS (SELECT cell, count(*) AS rows FROM needs GROUP BY cell), t AS (SELECT cell, count(*) * 32 AS tensor_bytes FROM g GROUP BY cell) SELECT cell, rows, rows * 128 AS bytes, tensor_bytes, 'ok' AS outcome FROM held JOIN t USING (cell)",
    "flop_model": f"WITH {_encoded()}, {_DIMS}, n AS (SELECT count(*) AS n FROM x) SELECT 'mttkrp' AS measure, 16 * n / 8.0 AS value FROM n UNION ALL SELECT 'factorise', 4096.0 UNION ALL SELECT 'solve', d * 256 / 8.0 FROM dim0 UNION ALL SELECT 'residual_direct', CAST(64 * n AS DOUBLE) FROM n UNION ALL SELECT 'residual_reuse', CAST(32 * d AS DOUBLE) FROM dim2",
    "top_labels": f"{_ACT} SELECT mode, idx, comp, val, place FROM (SELECT *, CAST(row_number() OVER (PARTITION BY mode, comp ORDER BY abs(val) DESC, idx) AS INTEGER) AS place FROM f) WHERE place <= 3",
    "nearest_rows": f"{_ACT}, u AS (SELECT idx, comp, val / sqrt(sum(val * val) OVER (PARTITION BY idx)) AS u FROM f WHERE mode = 0) SELECT a.idx AS q, b.idx, round(sum(a.u * b.u), 6) AS cosine FROM u a JOIN u b ON a.comp = b.comp AND a.idx <> b.idx WHERE a.idx % 50 = 0 GROUP BY ALL",
    "recommend_topk": f"WITH {_encoded('brand')}, {_DIMS}, f AS ({_long(3)}), s AS (SELECT a.idx AS user, b.idx AS item, sum(a.val * b.val) AS score FROM f a JOIN f b ON a.comp = b.comp WHERE a.mode = 0 AND b.mode = 1 AND NOT EXISTS (SELECT 1 FROM x WHERE i0 = a.idx AND i1 = b.idx) GROUP BY ALL) SELECT * FROM (SELECT *, CAST(row_number() OVER (PARTITION BY user ORDER BY score DESC, item) AS INTEGER) AS place FROM s) WHERE place <= 3",
    "holdout_split": f"WITH {_encoded()} SELECT * FROM x WHERE {_SPLIT}",
    "heldout_anti_join": f"WITH {_encoded()} SELECT * FROM x WHERE {_SPLIT}",
    "marginals_cube": f"WITH coo AS ({COO['brand']}) SELECT k1, k2, sum(val) AS total, count(*) AS n FROM coo GROUP BY CUBE (k1, k2)",
    "marginals_rollup": f"WITH coo AS ({COO['brand']}) SELECT k1, k2, sum(val) AS total FROM coo GROUP BY ROLLUP (k1, k2)",
    "grouping_sets": f"WITH coo AS ({COO['brand']}) SELECT k1, k2, sum(val) AS total, CAST(grouping(k1) AS INTEGER) AS g1 FROM coo GROUP BY GROUPING SETS ((k1), (k2), ())",
    "tensor_add": f"{_BRAND} SELECT i0, i1, i2, sum(val) AS val FROM (SELECT * FROM x WHERE i0 % 2 = 0 UNION ALL SELECT * FROM x WHERE i0 % 3 = 0) GROUP BY ALL",
    "support_intersect": f"{_BRAND} SELECT i0, i1, i2 FROM x WHERE i0 % 2 = 0 INTERSECT SELECT i0, i1, i2 FROM x WHERE i0 % 3 = 0",
    "support_except": f"{_BRAND} SELECT i0, i1, i2 FROM x WHERE i0 % 2 = 0 EXCEPT SELECT i0, i1, i2 FROM x WHERE i0 % 3 = 0",
    "asof_factor": "SELECT a.event_id, a.user_id, a.ts, b.value AS last_value FROM (SELECT * FROM events WHERE event_type <> 'purchase') a ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'purchase') b ON a.user_id = b.user_id AND a.ts >= b.ts",
    "interval_pairs": "SELECT a.event_id AS a_id, b.event_id AS b_id FROM events a JOIN events b ON b.ts BETWEEN a.ts - INTERVAL 300 SECOND AND a.ts + INTERVAL 300 SECOND WHERE a.event_type = 'error' AND b.event_type = 'purchase'",
    "slice_percentiles": f"WITH {_encoded()}, h AS (SELECT count(*) AS cnt FROM x GROUP BY i0) SELECT " + ", ".join(f"CAST(quantile_cont(cnt, {q / 100}) AS DOUBLE) AS p{q}" for q in (25, 50, 75, 99)) + " FROM h",
    "pivot_view": f"WITH coo AS ({COO['brand']}) SELECT k1, " + ", ".join(f"sum(val) FILTER (WHERE k2 = '{t}') AS \"{t}\"" for t in ("ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD")) + " FROM coo GROUP BY k1",
    "topk_slices": f"WITH {_encoded()} SELECT i1 AS idx, count(*) AS cnt FROM x GROUP BY i1 ORDER BY cnt DESC, idx LIMIT 20",
    "tfidf_values": f"WITH coo AS ({COO['review']}), df AS (SELECT k2, count(DISTINCT k1) AS df FROM coo GROUP BY k2) SELECT k1, k2, round(val * ln((SELECT count(DISTINCT k1) FROM coo) / CAST(df AS DOUBLE)), 6) AS tfidf FROM coo JOIN df USING (k2)",
    "moving_activity": f"WITH coo AS ({COO['activity']}), d AS (SELECT k2, sum(val) AS n FROM coo GROUP BY k2) SELECT k2, n, sum(n) OVER (ORDER BY k2 RANGE BETWEEN INTERVAL 6 DAY PRECEDING AND CURRENT ROW) AS week FROM d",
    "url_host_tensor": "SELECT regexp_extract(url, '^https?://([^/]+)', 1) AS host, regexp_extract(url, '^https?://[^/]+/([a-z]+)/', 1) AS lang, count(*) AS n FROM pages GROUP BY ALL",
    "calendar_modes": "SELECT CAST(year(l_shipdate) AS INTEGER) AS y, CAST(month(l_shipdate) AS INTEGER) AS m, CAST(isodow(l_shipdate) - 1 AS INTEGER) AS d, sum(l_quantity) AS total FROM lineitem GROUP BY ALL",
    "array_row_product": "SELECT idx, " + " + ".join(f"({_entry(0, 'idx', k)}) * ({_entry(1, 'idx', k)})" for k in range(3)) + " AS total FROM (SELECT unnest(range(300)) AS idx)",
    "vector_sum_udaf": "SELECT idx % 7 AS g, " + ", ".join(f"sum({_entry(0, 'idx', k)}) AS s{k}" for k in range(3)) + " FROM (SELECT unnest(range(600)) AS idx) GROUP BY 1",
    "sql_subquery_support": f"WITH {_encoded('activity')} SELECT i0, i1, i2, val FROM x a WHERE EXISTS (SELECT 1 FROM x b WHERE b.i0 = a.i0 AND b.val >= 4) AND a.val > (SELECT avg(val) FROM x)",
    "stream_tumbling": "SELECT date_trunc('day', ts) AS begin, user_id, event_type, count(*) AS n, round(sum(value), 2) AS total FROM events GROUP BY ALL",
    "stream_sliding": "SELECT w AS begin, event_type, count(*) AS n FROM (SELECT time_bucket(INTERVAL 6 HOUR, ts) - INTERVAL 6 HOUR * k AS w, event_type FROM events, (SELECT unnest(range(4)) AS k)) GROUP BY ALL",
    "stream_session": "SELECT min(ts) AS begin, user_id, count(*) AS n FROM (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS s FROM (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s",
    "stream_dedup": "SELECT DISTINCT event_id, user_id FROM events",
    "stream_dictionary": "SELECT count(*) AS n, count(*) AS keys, count(*) AS numbers, CAST(0 AS BIGINT) AS first, count(*) - 1 AS last, CAST(sum(user_id) AS BIGINT) AS key_sum FROM (SELECT DISTINCT user_id FROM events WHERE user_id IS NOT NULL)",
    "stream_refresh": "SELECT count(*) AS nnz, count(DISTINCT user_id) AS users, count(DISTINCT event_type) AS types, CAST(sum(n * n) AS DOUBLE) AS norm_sq, true AS fitted FROM (SELECT user_id, event_type, count(*) AS n FROM events WHERE user_id IS NOT NULL AND event_type IS NOT NULL GROUP BY ALL)",
}
ORACLES["inner_reuse"] = ORACLES["inner_direct"]
ORACLES["sql_grid_trace"] = ORACLES["grid_shape_trace"]
#: The means of both layouts over eight cells; the grid's mean does not depend on which of its touchers owns a row.
ORACLES["volume_reduction"] = (
    f"SELECT round(100 * (1 - g / s), 6) AS per_cent FROM ({_GRID} SELECT 2 * 2 * count(*) / 8.0 AS g FROM moved), "
    f"({_slab(8)} SELECT 2 * count(*) / 8.0 AS s FROM once WHERE cell <> owner)"
)
for _n in range(3):
    ORACLES[f"slice_counts_m{_n}"] = f"WITH {_encoded()} SELECT i{_n} AS idx, count(*) AS cnt FROM x GROUP BY ALL"
    ORACLES[f"mttkrp_join_m{_n}"] = _mttkrp("purchase", _n, 4)
    _a, _b = (m for m in range(3) if m != _n)
    ORACLES[f"unfold_m{_n}"] = f"WITH {_encoded()}, {_DIMS} SELECT i{_n} AS row, i{_a} + i{_b} * (SELECT d FROM dim{_a}) AS col, val FROM x"
