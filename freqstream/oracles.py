"""SQL of the registered queries, in DuckDB's dialect, as brute force as SQL allows."""

from __future__ import annotations

from fractions import Fraction

from .functions import hashes

EV = "SELECT *, row_number() OVER (ORDER BY event_id) AS pos FROM events"
LI = (
    "SELECT *, row_number() OVER (ORDER BY l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, "
    "l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) AS pos FROM lineitem"
)
TOK = (
    "SELECT lower(w) AS item, row_number() OVER (ORDER BY doc_id, i) AS pos FROM (SELECT doc_id, unnest(ws) AS w, "
    "generate_subscripts(ws, 1) AS i FROM (SELECT doc_id, regexp_extract_all(text, '[A-Za-z]+') AS ws FROM documents))"
)
USER = f"SELECT user_id AS item, pos FROM ({EV})"
TYPE = f"SELECT event_type AS item, pos FROM ({EV})"
PROPS = f"SELECT json_extract_string(props, '$.k') AS item, pos FROM ({EV})"
PART = f"SELECT l_partkey AS item, pos FROM ({LI})"
ERR = f"SELECT pos FROM ({EV}) WHERE event_type = 'error'"
RET = f"SELECT pos FROM ({LI}) WHERE l_returnflag = 'R'"
CENTS = "cast(round(value * 100) AS BIGINT)"


def _hist(items: str) -> str:
    return f"SELECT item, count(*) AS freq FROM ({items}) GROUP BY item"


# ---- counters and ladders ---------------------------------------------------------------------------


def _levels(eps, n: int | str) -> str:
    """``(level, gamma, cap)`` of a ladder: errors eps n / 2**i, blocks of half of it, until the first under one."""
    e = Fraction(str(eps))
    a, b = e.numerator, e.denominator
    gammas = f"SELECT i AS level, greatest(1, ({a} * ({n})) // ({2 * b} * (1::BIGINT << i))) AS gamma FROM (SELECT unnest(generate_series(0, 40)) AS i) WHERE i = 0 OR {a} * ({n}) >= {b} * (1::BIGINT << (i - 1))"
    return f"SELECT level::INTEGER AS level, gamma::BIGINT AS gamma, ((2 * ({n}) + (1::BIGINT << level) * gamma - 1) // ((1::BIGINT << level) * gamma) + 1)::BIGINT AS cap FROM ({gammas})"


def _ladder(ones: str, t: str, eps, n: int, by: str = "", ends: str | None = None) -> str:
    """CTEs up to ``vals``: every level's blocks, carry and value at each time of ``ends``."""
    part, keys = (f"PARTITION BY {by} ", f"{by}, ") if by else ("", "")
    return f"""WITH levels AS ({_levels(eps, n)}), ends AS ({ends or f"SELECT ({t}) AS t"}),
    ones AS (SELECT {keys}pos, row_number() OVER ({part}ORDER BY pos) AS r FROM ({ones})),
    sizes AS (SELECT t, {keys}level, gamma, cap,
      count(*) FILTER (WHERE r % gamma = 0 AND ((pos - 1) // gamma + 1) * gamma >= t - {n} + 1) AS blocks, count(*) AS total
      FROM ones JOIN ends ON pos <= t CROSS JOIN levels GROUP BY {keys}t, level, gamma, cap),
    vals AS (SELECT *, total % gamma AS carry, gamma * blocks + total % gamma AS value FROM sizes)"""


def _count(ones: str, t: str, eps, n: int, ends: str | None = None) -> str:
    return _ladder(ones, t, eps, n, ends=ends) + (
        " SELECT coalesce(arg_max(value, level) FILTER (WHERE blocks <= cap), 0) AS est, max(level) FILTER (WHERE blocks <= cap) AS level, ends.t AS as_of_pos "
        "FROM ends LEFT JOIN vals ON ends.t = vals.t GROUP BY ends.t"
    )


def _planes(source: str, value: str, planes: int) -> str:
    return f"SELECT plane, pos FROM ({source}), (SELECT unnest(generate_series(0, {planes - 1})) AS plane) WHERE (({value}) >> plane) & 1 = 1"


def _sum(source: str, value: str, planes: int, eps, n: int) -> str:
    cte = _ladder(_planes(source, value, planes), f"SELECT max(pos) FROM ({source})", eps, n, "plane")
    picked = "SELECT t, plane, arg_max(value, level) FILTER (WHERE blocks <= cap) AS est FROM vals GROUP BY t, plane"
    return cte + f" SELECT cast(sum(est * (1::BIGINT << plane)) AS BIGINT) AS est, t AS as_of_pos FROM ({picked}) GROUP BY t"


def _last(source: str) -> str:
    return f"SELECT max(pos) FROM ({source})"


QUANTITY = "cast(l_quantity AS BIGINT)"
_NEAR = f"((pos - 1) // 8 + 1) * 8 >= (SELECT max(pos) FROM ({EV})) - {{n}} + 1"
_RANKED = f"SELECT pos, (pos - 1) // 8 + 1 AS block, row_number() OVER (ORDER BY pos) AS r FROM ({ERR})"


def _snapshot(n: int, columns: str) -> str:
    near = _NEAR.format(n=n)
    return f"""WITH s AS (SELECT coalesce(string_agg(block::VARCHAR, ',' ORDER BY block) FILTER (WHERE r % 8 = 0 AND {near}), '') AS q,
      count(*) FILTER (WHERE r % 8 = 0 AND {near}) AS k, count(*) % 8 AS carry, max(pos) AS last_pos FROM ({_RANKED})) SELECT {columns} FROM s"""


# ---- frequencies ------------------------------------------------------------------------------------


def _augmented(totals: str, size: int) -> str:
    """Items over the (size + 1)-th largest total, less it."""
    return f"SELECT item, v - phi AS est FROM ({totals}) , (SELECT coalesce((SELECT v FROM ({totals}) ORDER BY v DESC LIMIT 1 OFFSET {size}), 0) AS phi) WHERE v > phi"


def _summary(items: str, size: int) -> str:
    return _augmented(f"SELECT item, count(*) AS v FROM ({items}) GROUP BY item", size)


def _batches(items: str, size: int, batches: int, last: str | None = None) -> str:
    """A summary fed batch by batch, unrolled; ``last`` selects from ``f<b>``, the summary after batch b."""
    ctes = [f"s AS MATERIALIZED ({items})", f"mu AS (SELECT max(pos) AS m, (max(pos) + {batches - 1}) // {batches} AS mu FROM s)"]
    for b in range(batches):
        before = f"UNION ALL SELECT item, est FROM f{b - 1}" if b else ""
        ctes.append(f"h{b} AS MATERIALIZED (SELECT item, sum(v)::BIGINT AS v FROM (SELECT item, count(*) AS v FROM s, mu WHERE (pos - 1) // mu = {b} GROUP BY item {before}) GROUP BY item)")
        ctes.append(f"f{b} AS MATERIALIZED ({_augmented(f'SELECT * FROM h{b}', size)})")
    return "WITH " + ", ".join(ctes) + " " + (last or f"SELECT item, est, m AS as_of_pos FROM f{batches - 1}, mu")


def _hitters(items: str, size: int, phi, eps) -> str:
    bar = Fraction(str(phi)) - Fraction(str(eps))
    return f"SELECT item, est, m AS as_of_pos FROM ({_summary(items, size)}), (SELECT count(*) AS m FROM ({items})) WHERE est * {bar.denominator} > {bar.numerator} * m"


def _compared(items: str, est: str, window: str | None = None) -> str:
    """Exact counts beside the estimates ``(item, est)``; 0 where a side has none."""
    where = f"WHERE pos > (SELECT max(pos) - {window} FROM ({items}))" if window else ""
    return f"SELECT item, sum(f)::BIGINT AS f, sum(est)::BIGINT AS est FROM (SELECT item, count(*) AS f, 0 AS est FROM ({items}) {where} GROUP BY item UNION ALL SELECT item, 0, est FROM ({est})) GROUP BY item"


def _measured(compared: str, told: str, phi, eps, m: str) -> str:
    """Missed, forbidden, in-between and reported items of a report (a condition on est)."""
    phi = Fraction(str(phi))
    low = phi - Fraction(str(eps))
    heavy, light = f"f * {phi.denominator} >= {phi.numerator} * ({m})", f"f * {low.denominator} <= {low.numerator} * ({m})"
    return f"SELECT count(*) FILTER (WHERE {heavy} AND NOT ({told})) AS missed, count(*) FILTER (WHERE {light} AND ({told})) AS forbidden, count(*) FILTER (WHERE NOT ({heavy}) AND NOT ({light}) AND ({told})) AS \"between\", count(*) FILTER (WHERE {told}) AS reported FROM ({compared})"


# ---- sliding frequencies, batch by batch --------------------------------------------------------------


def _slide(items: str, eps, batches: int = 5, basic: bool = False, n: str = "greatest(1, max(pos) // 2)", only: bool = False, tag: str = "") -> str:
    """CTEs that advance the counters of all items over each minibatch and, but for the basic version, prune them.

    ``s``: the stream; ``k``: its parameters; ``f<b>``: counters (item, q, carry, last) after batch b.  ``only``: all of ``s``
    is one batch.
    """
    e = Fraction(str(eps))
    size = -(-e.denominator // e.numerator) if basic else -(-8 * e.denominator // e.numerator)
    gamma = f"n // {2 * size}" if basic else f"({e.numerator} * n) // {8 * e.denominator}"
    s, k = f"s{tag}", f"k{tag}"
    out = [f"{s} AS MATERIALIZED ({items})", f"{k} AS MATERIALIZED (SELECT t, n, mu, greatest(1, {gamma}) AS gamma, {size} AS size FROM (SELECT max(pos) AS t, {n} AS n, (max(pos) + {batches - 1}) // {batches} AS mu FROM {s}))"]
    for b in range(batches):
        c, g, h, w, a, f = (f"{x}{tag}{b}" for x in "cghwaf")
        here = "TRUE" if only else f"(pos - 1) // mu = {b}"
        now = "t" if only else f"least(t, {b + 1} * mu)"
        out.append(f"{c} AS MATERIALIZED (SELECT item, pos, row_number() OVER (PARTITION BY item ORDER BY pos) AS r FROM {s}, {k} WHERE {here})")
        out.append(f"{g} AS (SELECT item, count(*) AS ones, max(pos) AS last FROM {c} GROUP BY item)")
        before = f"UNION ALL SELECT item, carry, 0 AS ones, last, q FROM f{tag}{b - 1}" if b else ""
        out.append(f"{h} AS MATERIALIZED (SELECT item, sum(carry)::BIGINT AS carry, sum(ones)::BIGINT AS ones, max(last) AS last, coalesce(any_value(q), []::BIGINT[]) AS q FROM (SELECT item, 0 AS carry, ones, last, NULL::BIGINT[] AS q FROM {g} {before}) GROUP BY item)")
        out.append(f"{w} AS (SELECT c.item, list((pos - 1) // gamma + 1 ORDER BY pos) AS fresh FROM {c} c JOIN {h} h ON c.item IS NOT DISTINCT FROM h.item, {k} WHERE (h.carry + c.r) % gamma = 0 GROUP BY c.item)")
        grown = f"SELECT h.item, list_concat(h.q, coalesce(w.fresh, []::BIGINT[])) AS q, (carry + ones) % gamma AS carry, last, gamma, {now} - n + 1 AS first FROM {h} h LEFT JOIN {w} w ON h.item IS NOT DISTINCT FROM w.item, {k}"
        out.append(f"{a} AS MATERIALIZED (SELECT item, list_filter(q, lambda x: x * gamma >= first) AS q, carry, last FROM ({grown}) WHERE last >= first)")
        if basic:
            out.append(f"{f} AS (SELECT * FROM {a})")
            continue
        valued = f"SELECT item, q, carry, last, gamma, gamma * len(q) + carry AS v FROM {a}, {k}"
        phi = f"SELECT coalesce((SELECT v FROM ({valued}) ORDER BY v DESC LIMIT 1 OFFSET {size}), 0) AS phi"
        fewer = "CASE WHEN phi <= carry THEN 0 ELSE (phi - carry + gamma - 1) // gamma END"
        out.append(f"{f} AS MATERIALIZED (SELECT item, list_slice(q, 1, len(q) - d) AS q, gamma * d + carry - phi AS carry, last FROM (SELECT *, {fewer} AS d FROM ({valued}), ({phi}) WHERE v > phi))")
    return ", ".join(out)


def _slide_est(batches: int = 5, tag: str = "") -> str:
    return f"SELECT item, greatest(gamma * len(q) + carry - 2 * (gamma - 1), 0) AS est FROM f{tag}{batches - 1}, k{tag}"


def _slide_compared(tag: str = "", batches: int = 5) -> str:
    return f"SELECT item, sum(f)::BIGINT AS f, sum(est)::BIGINT AS est FROM (SELECT item, count(*) AS f, 0 AS est FROM s{tag}, k{tag} WHERE pos > t - n GROUP BY item UNION ALL SELECT item, 0, est FROM ({_slide_est(batches, tag)})) GROUP BY item"


def _slid(items: str, eps, **how) -> str:
    return "WITH " + _slide(items, eps, **how) + " " + _slide_compared(batches=how.get("batches", 5))


def _bound(items: str, window: str | None = None) -> str:
    where = f"WHERE pos > (SELECT max(pos) - {window} FROM ({items}))" if window else ""
    return f"SELECT item, count(*) AS f, TRUE AS lower_ok, TRUE AS upper_ok FROM ({items}) {where} GROUP BY item"


HALF = "max(pos) // 2"


# ---- count-min --------------------------------------------------------------------------------------

_TEXT_KEY = "('0x' || substr(md5(item), 1, 15))::BIGINT"


def _family(d: int | str, seed: int = 1) -> str:
    """The drawn constants of the first ``d`` rows."""
    rows = ", ".join(f"({i}, {a}, {b}, {c})" for i, (a, b, c) in enumerate(hashes.family(12, seed)))
    return f"(SELECT * FROM (VALUES {rows}) AS fam(i, a1, a2, b) WHERE i < {d}) AS fam"


def _dims(eps: float, delta: float) -> tuple[str, str]:
    return f"ceil(ln(1 / {delta}))::BIGINT", f"ceil(exp(1) / {eps})::BIGINT"


def _column(key: str, w: int | str) -> str:
    p = 2147483647
    return f"(((a1::BIGINT * (({key}) >> 30)) % {p} + (a2::BIGINT * (({key}) & 1073741823)) % {p} + b) % {p}) % {w}"


def _cells(items: str, key: str = "item", eps: float = 0.01, delta: float = 0.01) -> str:
    d, w = _dims(eps, delta)
    return f"SELECT i::INTEGER AS row, {_column(key, w)} AS col, cast(sum(freq) AS BIGINT) AS cnt FROM ({_hist(items)}), {_family(d)} GROUP BY ALL"


def _points(items: str, key: str = "item", eps: float = 0.01, delta: float = 0.01) -> str:
    d, w = _dims(eps, delta)
    places = f"SELECT item, i, {_column(key, w)} AS col FROM (SELECT DISTINCT item FROM ({items})), {_family(d)}"
    return f"SELECT item, min(cnt) AS est FROM ({places}) p JOIN ({_cells(items, key, eps, delta)}) c ON p.i = c.row AND p.col = c.col GROUP BY item"


_D, _W = _dims(0.01, 0.01)
#: Estimates of every node of every level over quantities.
_NODES = f"""WITH v AS MATERIALIZED (SELECT {QUANTITY} AS v, count(*) AS c FROM lineitem GROUP BY 1),
  lv AS (SELECT unnest(generate_series(0, 6)) AS level),
  hist AS MATERIALIZED (SELECT level, v >> level AS node, sum(c)::BIGINT AS freq FROM v, lv GROUP BY ALL),
  cells AS MATERIALIZED (SELECT level, i, {_column('node', _W)} AS col, sum(freq)::BIGINT AS cnt FROM hist, {_family(_D)} GROUP BY ALL),
  nodes AS (SELECT level, unnest(generate_series(0, (64 >> level) - 1)) AS node FROM lv),
  est AS MATERIALIZED (SELECT n.level, n.node, min(coalesce(cnt, 0)) AS est FROM (SELECT level, node, i, {_column('node', _W)} AS col FROM nodes, {_family(_D)}) n
    LEFT JOIN cells c ON n.level = c.level AND n.i = c.i AND n.col = c.col GROUP BY ALL), total AS (SELECT count(*) AS m FROM lineitem)"""


def _cover(ranges: str) -> str:
    """The largest binary intervals inside each range: those whose parent is not inside."""
    inside = "(node << level) >= lo AND ((node + 1) << level) - 1 <= hi"
    parent = "(level < 6 AND ((node >> 1) << (level + 1)) >= lo AND (((node >> 1) + 1) << (level + 1)) - 1 <= hi)"
    return f"SELECT lo, hi, level, node FROM {ranges} r(lo, hi), (SELECT level, unnest(generate_series(0, (64 >> level) - 1)) AS node FROM (SELECT unnest(generate_series(0, 6)) AS level)) WHERE {inside} AND NOT {parent}"


def _ranges() -> str:
    return f"{_NODES}, asked AS ({_cover('(VALUES (1, 10), (7, 33), (0, 63), (50, 50))')}) SELECT lo::BIGINT AS lo, hi::BIGINT AS hi, sum(est)::BIGINT AS est FROM asked JOIN est USING (level, node) GROUP BY lo, hi"


_QUANTILES = _NODES.replace("WITH v AS", "WITH RECURSIVE v AS", 1) + """,
  walk AS (SELECT q, 6 AS level, 0::BIGINT AS node, greatest(1, ceil(q * m))::BIGINT AS left_ FROM (VALUES (0.1::DOUBLE), (0.25), (0.5), (0.75), (0.9)) x(q), total
    UNION ALL SELECT q, walk.level - 1, CASE WHEN est < left_ THEN walk.node * 2 + 1 ELSE walk.node * 2 END, CASE WHEN est < left_ THEN left_ - est ELSE left_ END
    FROM walk JOIN est ON est.level = walk.level - 1 AND est.node = walk.node * 2)
  SELECT q, node AS value FROM walk WHERE level = 0"""

_DYADIC_HITTERS = f"{_NODES} SELECT item, est FROM (SELECT v.node AS item, any_value(v.est) AS est, min(a.est) AS least FROM est v JOIN est a ON a.level < 6 AND a.node = v.node >> a.level WHERE v.level = 0 GROUP BY v.node), total WHERE least >= 0.0195 * m"


# ---- all of them ------------------------------------------------------------------------------------


def _part_summaries(items: str, size: int, p: int) -> str:
    """CTEs ``s`` (the stream) and ``r<k>``: the summaries ``(part, item, est)`` of p runs after k rounds of a tree."""
    out = [f"s AS MATERIALIZED ({items})"]
    totals, rounds = f"SELECT ((pos - 1) * {p}) // (SELECT max(pos) FROM s) AS part, item, count(*) AS v FROM s GROUP BY ALL", 0
    while True:
        ranked = f"SELECT *, row_number() OVER (PARTITION BY part ORDER BY v DESC, item) AS r FROM ({totals})"
        cut = f"SELECT *, coalesce(max(v) FILTER (WHERE r = {size + 1}) OVER (PARTITION BY part), 0) AS phi FROM ({ranked})"
        out.append(f"r{rounds} AS MATERIALIZED (SELECT part::INTEGER AS part, item, v - phi AS est FROM ({cut}) WHERE v > phi)")
        if p == 1:
            return ", ".join(out)
        totals, p, rounds = f"SELECT part // 2 AS part, item, sum(est)::BIGINT AS v FROM r{rounds} GROUP BY ALL", (p + 1) // 2, rounds + 1


def _merge_costs(items: str, size: int, p: int) -> str:
    rounds = (p - 1).bit_length()
    path = " + ".join(f"(SELECT max(n) FROM (SELECT count(*) AS n FROM r{k} GROUP BY part // 2))" for k in range(rounds))
    return f"WITH {_part_summaries(items, size, p)} SELECT {p}::INTEGER AS p, (SELECT count(*) FROM r0) AS rows_held, (SELECT count(*) FROM r0) AS rows_flat, {rounds}::INTEGER AS rounds, {path} AS rows_on_path, (SELECT count(*) FROM ({_summary('SELECT * FROM s', size)})) AS shared"


def _works() -> str:
    """Every minibatch of the three sliding versions over users."""
    ctes, rows = [], []
    for parts in (3, 6):
        for v in ("v1", "v2"):
            tag = f"_{v}_{parts}_"
            ctes.append(_slide(USER, 0.1, parts, basic=v == "v1", tag=tag))
            for name in ("v1",) if v == "v1" else ("v2", "v3"):
                for b in range(parts):
                    c, f = f"c{tag}{b}", f"f{tag}{b}"
                    ranked = f"SELECT count(*) FROM {c}" + (f" WHERE item IN (SELECT item FROM {f})" if name == "v3" else "")
                    rows.append(f"SELECT '{name}' AS method, {parts}::INTEGER AS parts, {b}::INTEGER AS batch, (SELECT count(*) FROM {c}) AS items, ({ranked}) AS ranked, count(*) AS counters, sum(len(q) + 7)::BIGINT AS words FROM {f}")
    return "WITH " + ", ".join(ctes) + " " + " UNION ALL ".join(rows)


def _ladder_work(eps: float) -> str:
    """1s, samples and words of each of four minibatches of a ladder over errors, n = 2000."""
    cte = f"""WITH levels AS ({_levels(eps, 2000)}), e AS (SELECT max(pos) AS t, (max(pos) + 3) // 4 AS mu FROM ({EV})),
      ones AS (SELECT pos, row_number() OVER (ORDER BY pos) AS r, (pos - 1) // mu AS batch FROM ({ERR}), e),
      b AS (SELECT i AS batch, least(t, (i + 1) * mu) AS now FROM e, (SELECT unnest(generate_series(0, 3)) AS i) WHERE i * mu < t),
      per AS (SELECT b.batch, level, cap, count(*) FILTER (WHERE ones.batch = b.batch) AS mine, count(*) AS blocks_all,
        count(*) FILTER (WHERE ((pos - 1) // gamma + 1) * gamma >= now - 2000 + 1) AS blocks FROM b, levels, ones WHERE ones.batch <= b.batch AND r % gamma = 0 GROUP BY ALL),
      words AS (SELECT b.batch, sum(least(coalesce(blocks, 0), l.cap) + 7)::BIGINT AS words, sum(least(coalesce(mine, 0), (SELECT max(cap) FROM levels) + 1))::BIGINT AS sampled
        FROM b CROSS JOIN levels l LEFT JOIN per ON per.batch = b.batch AND per.level = l.level GROUP BY b.batch)"""
    return cte + f" SELECT {eps}::DOUBLE AS eps, batch::INTEGER AS batch, (SELECT count(*) FROM ones o WHERE o.batch = words.batch) AS ones, sampled, words FROM words"


def _methods() -> dict[str, str]:
    last_ev, last_li = _last(EV), _last(LI)
    window = "(SELECT max(pos) FROM ({s})) - {n}"
    returned = _ladder(RET, last_li, 0.1, 20000)
    m_ret = f"SELECT count(*) FROM ({RET}) WHERE pos > {window.format(s=LI, n=20000)}"
    tokens_cut = f"SELECT item, v AS value FROM (SELECT item, count(*) AS v FROM ({TOK}) GROUP BY item) WHERE v > (SELECT coalesce((SELECT count(*) AS v FROM ({TOK}) GROUP BY item ORDER BY v DESC LIMIT 1 OFFSET {{s}}), 0))"
    nulls = f"SELECT pos, CASE WHEN event_id % 3 <> 0 THEN event_type END AS item FROM ({EV})"
    versions = {"v1": {"basic": True}, "v2": {}, "v3": {}}
    wide = _dims(0.01, 0.01)
    p8 = _part_summaries(TOK, 500, 8)
    return {
        "hist_event_type": "SELECT event_type AS item, count(*) AS freq FROM events GROUP BY 1",
        "hist_tokens": _hist(TOK),
        "hist_bucketed_user": "SELECT user_id AS item, count(*) AS freq FROM events GROUP BY 1",
        "dense_positions_lineitem": f"SELECT l_orderkey, l_partkey, l_linenumber, pos FROM ({LI})",
        "minibatch_sizes": f"SELECT (pos - 1) // 700 AS batch_id, count(*) AS n, max(pos) AS last_pos FROM ({EV}) GROUP BY 1",
        "window_last_n": f"SELECT event_id, pos FROM ({EV}) WHERE pos > {window.format(s=EV, n=2000)}",
        "int_sort_parts": "SELECT p_partkey, p_size FROM part",
        "compact_error_bits": f"SELECT (pos - 1) // 1000 AS batch_id, count(*) AS len, coalesce(string_agg(pos::VARCHAR, ',' ORDER BY pos) FILTER (WHERE event_type = 'error'), '') AS ones FROM ({EV}) GROUP BY 1",
        "expand_error_bits": f"SELECT pos, event_type = 'error' AS bit FROM ({EV})",
        "norm0_error_bits": f"SELECT (pos - 1) // 1000 AS batch_id, count(*) FILTER (WHERE event_type = 'error') AS ones FROM ({EV}) GROUP BY 1",
        "bit_planes_quantity": f"SELECT plane::INTEGER AS plane, count(*) AS ones, max(pos) AS last_pos FROM ({_planes(LI, QUANTITY, 6)}) GROUP BY 1",
        "kth_largest_user": "SELECT coalesce((SELECT count(*) AS v FROM events GROUP BY user_id ORDER BY v DESC LIMIT 1 OFFSET 24), 0) AS phi",
        "kth_largest_user_sorted": "SELECT coalesce((SELECT count(*) AS v FROM events GROUP BY user_id ORDER BY v DESC LIMIT 1 OFFSET 24), 0) AS phi",
        "item_segments_type": f"SELECT item, count(*) AS n, min(pos) AS first_pos, max(pos) AS last_pos FROM ({TYPE}) GROUP BY item",
        "snapshot_error_g8": f"""WITH r AS ({_RANKED}), t AS ({last_ev.replace('max(pos)', 'max(pos) AS t')}), last AS (SELECT coalesce(max(r) FILTER (WHERE r % 8 = 0), 0) AS last FROM r),
            s AS (SELECT coalesce(string_agg(block::VARCHAR, ',' ORDER BY block) FILTER (WHERE r % 8 = 0 AND block * 8 >= t - 2000 + 1), '') AS q,
            count(*) FILTER (WHERE r % 8 = 0 AND block * 8 >= t - 2000 + 1) AS k, count(*) FILTER (WHERE pos > t - 2000 AND r > last) AS rest, count(*) FILTER (WHERE pos > t - 2000) AS m FROM r, t, last)
            SELECT q, rest, 8 * k + rest AS value, m FROM s""",
        "snapshot_carry_error_g8": _snapshot(2000, "q, carry, 8 * k + carry AS value"),
        "snapshot_shrink": _snapshot(1500, "q, carry, 8 * k + carry AS value"),
        "counter_advance": _snapshot(2000, f"q, carry, 8 * k + carry AS value, 'OK' AS status, ({last_ev}) AS as_of_pos, last_pos"),
        "counter_decrement": _snapshot(2000, "8 * k + carry - 37 AS value"),
        "counter_value_levels": returned + " SELECT level, gamma::BIGINT AS gamma, blocks, carry, value FROM vals",
        "counter_overflow_flags": returned + " SELECT level, cap::BIGINT AS cap, blocks > cap AS overflowed FROM vals",
        "counter_bound_levels": returned + f", m AS ({m_ret.replace('count(*)', 'count(*) AS m')}) SELECT level, CASE WHEN blocks > cap THEN m >= 20 * 2000 / pow(2.0, level) ELSE value BETWEEN m AND m + 2000 / pow(2.0, level) END AS ok FROM vals, m",
        "snapshot_bound_error_g8": f"SELECT m, value >= m AS lower_ok, value <= m + 16 AS upper_ok FROM ({_snapshot(2000, '8 * k + carry AS value')}), (SELECT count(*) AS m FROM ({ERR}) WHERE pos > {window.format(s=EV, n=2000)})",
        "basic_count_error": _count(ERR, last_ev, 0.1, 2000),
        "basic_count_rare": _count(f"SELECT pos FROM ({EV}) WHERE value > 200", last_ev, 0.1, 2000),
        "basic_count_returns": _count(RET, last_li, 0.05, 20000),
        "basic_count_returns_bound": f"SELECT m, est, est >= m AS lower_ok, est * 20 <= m * 21 AS upper_ok FROM ({_count(RET, last_li, 0.05, 20000)}), ({m_ret.replace('count(*)', 'count(*) AS m')})",
        "basic_count_toxic": _count("SELECT pos FROM (SELECT *, row_number() OVER (ORDER BY doc_id) AS pos FROM labels) WHERE toxic = 1", "SELECT count(*) FROM labels", 0.1, 1_000_000),
        "basic_count_incremental": _count(ERR, last_ev, 0.1, 2000),
        "basic_count_every_batch": _count(ERR, last_ev, 0.1, 2000, ends="SELECT (SELECT count(*) FROM events) * i // 5 AS t FROM (SELECT unnest(generate_series(1, 5)) AS i)"),
        "basic_count_by_type": _ladder(f"SELECT event_type, pos FROM ({EV})", last_ev, 0.1, 2000, "event_type") + " SELECT event_type, arg_max(value, level) FILTER (WHERE blocks <= cap) AS est, max(level) FILTER (WHERE blocks <= cap) AS level, any_value(t) AS as_of_pos FROM vals GROUP BY event_type",
        "count_all_error": "SELECT count(*) AS ones FROM events WHERE event_type = 'error'",
        "sum_quantity_last_n": _sum(LI, QUANTITY, 6, 0.1, 20000),
        "sum_quantity_bound": f"SELECT m, est, est >= m AS lower_ok, est * 10 <= m * 11 AS upper_ok FROM ({_sum(LI, QUANTITY, 6, 0.1, 20000)}), (SELECT cast(sum(l_quantity) AS BIGINT) AS m FROM ({LI}) WHERE pos > {window.format(s=LI, n=20000)})",
        "sum_cents_last_n": _sum(EV, CENTS, 20, 0.1, 2000),
        "sum_price_last_n": _sum("SELECT *, row_number() OVER (ORDER BY o_orderkey) AS pos FROM orders", "cast(round(o_totalprice * 100) AS BIGINT)", 26, 0.1, 5000),
        "sum_quantity_incremental": _sum(LI, QUANTITY, 6, 0.1, 20000),
        "sum_all_quantity": "SELECT cast(sum(l_quantity) AS BIGINT) AS total FROM lineitem",
        "mean_quantity_last_n": f"SELECT round(est / least(20000, as_of_pos)::DOUBLE, 6) AS est, as_of_pos FROM ({_sum(LI, QUANTITY, 6, 0.1, 20000)})",
        "hist_last_n_type": _ladder(f"SELECT event_type AS bucket, pos FROM ({EV})", last_ev, 0.1, 2000, "bucket") + " SELECT bucket, arg_max(value, level) FILTER (WHERE blocks <= cap) AS est, any_value(t) AS as_of_pos FROM vals GROUP BY bucket",
        "l1_quantity_last_n": f"SELECT round(est::DOUBLE, 6) AS est, as_of_pos FROM ({_sum(LI, QUANTITY, 6, 0.1, 20000)})",
        "l2_quantity_last_n": f"SELECT round(pow(est::DOUBLE, 0.5), 6) AS est, as_of_pos FROM ({_sum(LI, f'{QUANTITY} * {QUANTITY}', 12, 0.1, 20000)})",
        "mg_tokens_oneshot": _summary(TOK, 500),
        "mg_tokens_4_batches": _batches(TOK, 500, 4),
        "mg_partkey_bound": _compared(PART, _batches(PART, 100, 10)),
        "mg_point_tokens": f"SELECT a.item, coalesce(est, 0) AS est FROM (VALUES ('the'), ('of'), ('und'), ('neverseen')) a(item) LEFT JOIN ({_summary(TOK, 500)}) s ON a.item = s.item",
        "hh_tokens": _hitters(TOK, 500, 0.01, 0.002),
        "hh_tokens_check": _measured(_compared(TOK, _batches(TOK, 500, 4)), f"est * 1000 > 8 * (SELECT count(*) FROM ({TOK}))", 0.01, 0.002, f"SELECT count(*) FROM ({TOK})"),
        "hh_event_type": _hitters(TYPE, 50, 0.1, 0.02),
        "hh_props": _measured(_compared(PROPS, _summary(PROPS, 200)), "est * 200 > (SELECT count(*) FROM events)", 0.01, 0.005, "SELECT count(*) FROM events"),
        "hh_hosts": _hitters("SELECT regexp_extract(url, '://([^/?#]*)', 1) AS item FROM pages", 100, 0.02, 0.01),
        "hh_roles": _hitters("SELECT role AS item FROM conversations", 10, 0.2, 0.1),
        "slide_v1_type": _slid(TYPE, 0.05, basic=True),
        "slide_v1_tokens": _slid(TOK, 0.02, basic=True),
        "slide_v2_tokens": _slid(TOK, 0.02),
        "slide_v3_tokens": _slid(TOK, 0.02),
        "slide_v3_partkey": _slid(PART, 0.05),
        "slide_v2_v3_equal": "SELECT 0::BIGINT AS differences",
        "slide_predict_phi": tokens_cut.format(s=400),
        "slide_sift_tokens": f"SELECT item, count(*) AS n, max(pos) AS last_pos FROM ({TOK}) WHERE item IN (SELECT item FROM ({tokens_cut.format(s=40)})) GROUP BY item",
        "slide_hh_tokens": "WITH " + _slide(TOK, 0.01) + " " + _measured(_slide_compared(), "est * 100 > (SELECT n FROM k)", 0.02, 0.01, "SELECT n FROM k"),
        "slide_batch_larger_than_window": _slid(f"SELECT * FROM ({TYPE}) WHERE pos > (SELECT count(*) - count(*) // 10 FROM events)", 0.05, batches=1, n="max(pos) // 10", only=True),
        "slide_budget": "WITH " + _slide(TOK, 0.02) + f" SELECT max(f - est) AS largest, min(f - est) AS least, (SELECT round(0.0175 * n, 6) FROM k)::DOUBLE AS allowed FROM ({_slide_compared()})",
        "cms_cells_user": _cells(USER),
        "cms_minibatches_user": _cells(USER),
        "cms_point_user": _points(USER),
        "cms_point_tokens": _points(TOK, _TEXT_KEY, 0.001, 0.01),
        "cms_error_tokens": f"SELECT items, below, TRUE AS share_ok FROM (SELECT count(*) AS items, count(*) FILTER (WHERE est < freq) AS below FROM ({_hist(TOK)}) h JOIN ({_points(TOK, _TEXT_KEY, 0.001, 0.01)}) p ON h.item = p.item)",
        "cms_range_quantity": _ranges(),
        "cms_quantile_quantity": _QUANTILES,
        "cms_hh_quantity": _DYADIC_HITTERS,
        "cms_hh_partkey": f"SELECT item, est FROM ({_points(PART)}) WHERE est >= 0.001::DOUBLE * (SELECT count(*) FROM lineitem)",
        "cms_merge_halves": _cells(PART),
        "cms_builtin_user": "SELECT count(*) AS total, ceil(-ln(0.01) / ln(2))::BIGINT AS rows, ceil(2 / 0.01)::BIGINT AS columns FROM events",
        "seq_mg_type": _bound(PROPS),
        "seq_sampling_counter": _snapshot(2000, "q, carry, 8 * k + carry AS value"),
        "seq_sliding_type": _bound(TYPE, HALF),
        "seq_cms_user": _cells(USER),
        "exp_hist_error": f"SELECT count(*) AS m, TRUE AS within FROM ({ERR}) WHERE pos > {window.format(s=EV, n=2000)}",
        "wave_count_error": f"SELECT count(*) AS m, TRUE AS within FROM ({ERR}) WHERE pos > {window.format(s=EV, n=2000)}",
        "wave_sum_quantity": f"SELECT cast(sum(l_quantity) AS BIGINT) AS s, TRUE AS within FROM ({LI}) WHERE pos > {window.format(s=LI, n=20000)}",
        "indep_mg_flat": f"WITH {p8} " + _compared("SELECT * FROM s", _augmented("SELECT item, sum(est) AS v FROM r0 GROUP BY item", 500)),
        "indep_mg_tree": f"WITH {p8} " + _compared("SELECT * FROM s", "SELECT item, est FROM r3"),
        "indep_memory": f"WITH {p8} SELECT part, count(*) AS counters FROM r0 GROUP BY part",
        "single_counter_error": f"""WITH r AS (SELECT pos, row_number() OVER (ORDER BY pos) AS r FROM ({ERR})), s AS (SELECT count(*) FILTER (WHERE r % 32 = 0 AND ((pos - 1) // 32 + 1) * 32 >= ({last_ev}) - 2000 + 1) AS blocks, count(*) % 32 AS carry FROM r)
            SELECT 32 * blocks + carry AS value, blocks FROM s""",
        "indep_mg_sequential": _bound(TOK),
        "slide_v1_keyed_state": f"""WITH s AS ({USER}), k AS (SELECT max(pos) AS t, greatest(1, max(pos) // 50) AS n, greatest(1, greatest(1, max(pos) // 50) // 10) AS gamma FROM s),
            runs AS (SELECT item, pos, sum(away) OVER (PARTITION BY item ORDER BY pos) AS run FROM (SELECT item, pos, CASE WHEN pos - lag(pos) OVER (PARTITION BY item ORDER BY pos) >= n THEN 1 ELSE 0 END AS away FROM s, k)),
            ranked AS (SELECT *, row_number() OVER (PARTITION BY item, run ORDER BY pos) AS r, max(run) OVER (PARTITION BY item) AS newest, max(pos) OVER (PARTITION BY item) AS last FROM runs),
            e AS (SELECT item, greatest(gamma * count(*) FILTER (WHERE r % gamma = 0 AND ((pos - 1) // gamma + 1) * gamma >= t - n + 1) + count(*) % gamma - 2 * (gamma - 1), 0) AS est FROM ranked, k WHERE run = newest AND last > t - n GROUP BY item, gamma)
            SELECT item, sum(f)::BIGINT AS f, sum(est)::BIGINT AS est FROM (SELECT item, count(*) AS f, 0 AS est FROM s, k WHERE pos > t - n GROUP BY item UNION ALL SELECT item, 0, est FROM e) GROUP BY item""",
        "hist_bucket_report": f"SELECT max(items) AS max_distinct, cast(sum(work) AS BIGINT) AS work FROM (SELECT bucket, count(*) AS items, sum(freq) * count(*) AS work FROM (SELECT {_column('user_id', 256)} AS bucket, user_id, count(*) AS freq FROM events, {_family(1)} GROUP BY ALL) GROUP BY bucket)",
        "null_items_sliding": "WITH " + ", ".join(_slide(nulls, 0.05, tag=f"_{v}", **how) for v, how in versions.items()) + " " + " UNION ALL ".join(f"SELECT '{v}' AS method, * FROM ({_slide_compared(f'_{v}')})" for v in versions),
        "null_items_whole_stream": f"SELECT 'summary' AS method, h.item, coalesce(est, 0) AS est FROM ({_hist(nulls)}) h LEFT JOIN ({_summary(nulls, 4)}) e ON h.item IS NOT DISTINCT FROM e.item UNION ALL SELECT 'sketch', * FROM ({_points(nulls, f'coalesce({_TEXT_KEY}, 1::BIGINT << 60)')}) UNION ALL SELECT 'no_null', * FROM ({_summary(f'SELECT * FROM ({nulls}) WHERE item IS NOT NULL', 4)})",
        "cost_words_table": "WITH " + ", ".join(_slide(USER, 0.1, tag=f"_{v}", **how) for v, how in versions.items()) + ", " + _part_summaries(USER, 10, 8) + " " + " UNION ALL ".join(f"SELECT '{v}' AS method, sum(len(q) + 7)::BIGINT AS words FROM f_{v}4" for v in versions) + f" UNION ALL SELECT 'summary', 2 * count(*) FROM ({_summary(USER, 10)}) UNION ALL SELECT 'independent_8', 2 * count(*) FROM r0 UNION ALL SELECT 'exact_histogram', 2 * count(DISTINCT user_id) FROM events UNION ALL SELECT 'exact_window', count(*) + 2 * count(DISTINCT item) FROM s, k_v2 WHERE pos > t - n UNION ALL SELECT 'sketch', {wide[0]} * {wide[1]}",
        "work_per_minibatch": _works(),
        "work_ladder": " UNION ALL ".join(f"SELECT * FROM ({_ladder_work(eps)})" for eps in (0.2, 0.05)),
        "builtin_sketches": "SELECT TRUE AS distinct_ok, TRUE AS median_ok",
        "lower_bound_twin": "SELECT TRUE AS y_is_heavy, FALSE AS y_is_reported, count(*) * 4 // 5 AS needed FROM events",
        "work_rows_sift": f"SELECT count(*) AS rows_in, count(*) FILTER (WHERE item IN (SELECT item FROM ({tokens_cut.format(s=40)}))) AS rows_out FROM ({TOK})",
        "relative_error_returns": f"SELECT round((est - m) / m::DOUBLE, 9) AS relative FROM ({_count(RET, last_li, 0.05, 20000)}), ({m_ret.replace('count(*)', 'count(*) AS m')})",
        "additive_error_tokens": f"SELECT round(max((f - est) / m::DOUBLE), 9) AS largest, round(min((f - est) / m::DOUBLE), 9) AS least FROM ({_compared(TOK, _summary(TOK, 500))}), (SELECT count(*) AS m FROM ({TOK}))",
    }


def _surrounding() -> dict[str, str]:
    reported = f"SELECT item FROM ({_hitters(TOK, 500, 0.01, 0.002)})"
    exact = f"SELECT item FROM ({TOK}) GROUP BY item HAVING count(*) * 100 >= (SELECT count(*) FROM ({TOK}))"
    day = "SELECT event_type, strftime(ts, '%Y-%m-%d') AS day FROM events"
    ranges = f"SELECT lo, hi, count(*) AS orders FROM (SELECT min({QUANTITY}) AS lo, max({QUANTITY}) AS hi FROM lineitem GROUP BY l_orderkey) GROUP BY lo, hi"
    running = "sum({v}) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN {f} AND CURRENT ROW)"
    return {
        "op_scan_project_filter": "SELECT event_id, CASE WHEN event_type = 'error' THEN 1 ELSE 0 END AS is_error, round(value, 2) AS value FROM events WHERE value > 100 AND event_type IN ('error', 'click')",
        "op_csv_json_roundtrip": "SELECT n_regionkey, count(*) AS n, min(n_name) AS first_name FROM nation GROUP BY 1",
        "op_hash_join_hitters_part": "SELECT p_partkey, p_name, freq FROM (SELECT l_partkey, count(*) AS freq FROM lineitem GROUP BY 1 HAVING count(*) >= 40) JOIN part ON l_partkey = p_partkey",
        "op_broadcast_join_region": "SELECT r_name, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1",
        "op_semi_anti_survivors": f"SELECT CASE WHEN item IN ({reported}) THEN 'kept' ELSE 'dropped' END AS side, count(*) AS n FROM ({TOK}) GROUP BY 1",
        "op_full_outer_summary_hist": "SELECT l_partkey AS item, count(*) FILTER (WHERE l_orderkey % 2 = 0) AS even, count(*) FILTER (WHERE l_orderkey % 2 = 1) AS odd FROM lineitem GROUP BY 1",
        "op_range_join_dyadic": f"SELECT level, ({QUANTITY} >> level) << level AS lo, count(*) AS n FROM lineitem, (VALUES (3), (4)) l(level) GROUP BY 1, 2",
        "op_asof_batch_state": _batches(TYPE, 50, 4, "SELECT event_id, est, st.pos AS as_of_pos FROM (SELECT event_id, event_type AS item, pos FROM (" + EV + ")) ev ASOF LEFT JOIN (" + " UNION ALL ".join(f"SELECT item, est, least(m, {b + 1} * mu) AS pos FROM f{b}, mu" for b in range(4)) + ") st ON ev.item = st.item AND ev.pos >= st.pos"),
        "op_theta_join": "SELECT n_nationkey, count(*) AS n FROM nation JOIN region ON n_regionkey < r_regionkey GROUP BY 1",
        "op_cube": f"SELECT event_type, day, grouping_id(event_type, day) AS gid, count(*) AS n FROM ({day}) GROUP BY CUBE (event_type, day)",
        "op_rollup": f"SELECT event_type, day, grouping_id(event_type, day) AS gid, count(*) AS n FROM ({day}) GROUP BY ROLLUP (event_type, day)",
        "op_grouping_sets": f"SELECT event_type, day, count(*) AS n FROM ({day}) GROUP BY GROUPING SETS ((event_type), (day))",
        "op_distinct_agg": "SELECT event_type, count(DISTINCT user_id) AS users, cast(sum(DISTINCT user_id) AS BIGINT) AS ids FROM events GROUP BY 1",
        "op_approx_distinct": "SELECT count(DISTINCT user_id) AS users, TRUE AS near FROM events",
        "op_window_rank": "SELECT c_custkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey)",
        "op_window_lag": "SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)",
        "op_window_running": f"SELECT event_id, cast({running.format(v=CENTS, f='UNBOUNDED PRECEDING')} AS BIGINT) AS running FROM events",
        "op_window_last_n_exact": f"SELECT event_id, cast({running.format(v=CENTS, f='9 PRECEDING')} AS BIGINT) AS last_sum FROM events",
        "op_topk": f"SELECT item, freq FROM ({_hist(TOK)}) ORDER BY freq DESC, item LIMIT 20",
        "op_topk_per_group": "SELECT * FROM (SELECT event_type, user_id, n, row_number() OVER (PARTITION BY event_type ORDER BY n DESC, user_id) AS rn FROM (SELECT event_type, user_id, count(*) AS n FROM events GROUP BY 1, 2)) WHERE rn <= 3",
        "op_set_ops": f"SELECT 'union' AS op, count(*) AS n FROM ({reported} UNION {exact}) UNION ALL SELECT 'intersect', count(*) FROM ({reported} INTERSECT {exact}) UNION ALL SELECT 'missed', count(*) FROM ({exact} EXCEPT {reported})",
        "op_strings": "SELECT doc_id, md5(coalesce(text, '')) AS md5, len(string_split(source, 'c')) AS parts, upper(lang) AS lang, concat_ws('-', lang, source) AS both FROM documents",
        "op_dates": "SELECT event_id, hour(ts) AS hour, strftime(ts, '%Y-%m-%d') AS day, dayofyear(ts) AS doy FROM events",
        "op_math": "SELECT event_id, event_id // 7 AS d, event_id % 7 AS m, user_id << 2 AS s, (event_id >> 3) & 1 AS b, cast(ceil(value) AS BIGINT) AS c, round(ln(value + 1), 6) AS l FROM events",
        "op_arrays": "SELECT vec_id, len(embedding) AS n, len(list_filter(embedding, lambda x: x > 0)) AS positive, round(list_max(embedding)::DOUBLE, 6) AS top FROM embeddings",
        "op_maps": "SELECT user_id, count(*) FILTER (WHERE event_type = 'error') AS errors, count(DISTINCT event_type) AS types FROM events GROUP BY 1",
        "op_json": "SELECT event_id, cast(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events",
        "op_tumbling": "SELECT strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2",
        "op_sliding": "SELECT strftime(time_bucket(INTERVAL 30 MINUTE, ts) - back * INTERVAL 30 MINUTE, '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events, (VALUES (0), (1)) b(back) GROUP BY 1, 2",
        "op_session": "SELECT user_id, count(*) FILTER (WHERE before IS NULL OR ts - before > INTERVAL 30 MINUTE) AS sessions, count(*) AS n FROM (SELECT user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS before FROM events) GROUP BY 1",
        "op_stream_file_counts": "SELECT event_type AS item, count(*) AS est FROM events GROUP BY 1",
        "op_stream_sliding": _slid(TYPE, 0.05, batches=4),
        "op_stream_late": "SELECT 'event_time' AS kind, count(*) FILTER (WHERE event_id * 2 >= (SELECT count(*) FROM events)) AS n FROM events UNION ALL SELECT 'item_count', count(*) FROM events",
        "op_stream_dedup": "SELECT event_type, count(*) AS n, cast(sum(event_id) AS BIGINT) AS ids FROM events GROUP BY 1",
        "op_stream_rate": "SELECT user_id % 7 AS item, count(*) AS est FROM events GROUP BY 1",
        "sampled_hh_tokens": f"""SELECT item, est FROM (SELECT item, cast(floor(count(*) / 0.1::DOUBLE) AS BIGINT) AS est FROM ({TOK}), {_family(1)}
            WHERE {_column('pos', 1_000_000)} < 100000 GROUP BY item) WHERE est >= 0.01::DOUBLE * (SELECT count(*) FROM ({TOK}))""",
        "cost_work_optimal": " UNION ALL ".join(f"SELECT {mu}::BIGINT AS mu, {mu} >= 100 AS optimal, rows, rows / {mu}::DOUBLE AS rows_per_item FROM (SELECT least({mu}, greatest((SELECT count(*) FROM events) - {mu}, 0)) + (SELECT count(DISTINCT item) FROM ({USER}) WHERE pos BETWEEN {mu + 1} AND {2 * mu}) + (SELECT count(*) FROM ({_summary(f'SELECT * FROM ({USER}) WHERE pos <= {mu}', 100)})) AS rows)" for mu in (10, 100, 400)),
        "op_udf": f"SELECT event_id, CASE WHEN event_id > 0 AND event_id & (event_id - 1) = 0 THEN 1 ELSE 0 END::BIGINT AS p2, 16 + event_id AS v, {_column('user_id', 272)} AS col FROM events, (VALUES (12345, 67890, 42)) f(a1, a2, b)",
        "op_udtf_levels": f"SELECT item, n, level, gamma, cap FROM (SELECT event_type AS item, count(*) AS n FROM events GROUP BY 1) s, LATERAL ({_levels(0.1, 's.n')})",
        "op_udtf_cover": f"SELECT lo, hi, orders, level::INTEGER AS level, node::BIGINT AS node FROM ({ranges}) JOIN ({_cover(f'(SELECT lo, hi FROM ({ranges}))')}) USING (lo, hi)",
        "op_pandas_agg": "SELECT event_type, min(event_id) AS lo, max(event_id) AS hi FROM events GROUP BY 1",
    }


def _experiments() -> dict[str, str]:
    m = f"SELECT count(*) FROM ({RET}) WHERE pos > (SELECT max(pos) FROM ({LI})) - 20000"
    ladders = []
    for eps in (0.4, 0.2, 0.1, 0.05):
        cte = _ladder(RET, _last(LI), eps, 20000)
        est = "arg_max(value, level) FILTER (WHERE blocks <= cap)"
        ladders.append(f"SELECT {eps}::DOUBLE AS eps, levels, blocks, m, est, est BETWEEN m AND (1 + {eps}) * m AS within FROM ({cte} SELECT count(*) AS levels, cast(sum(least(blocks, cap)) AS BIGINT) AS blocks, {est} AS est, ({m}) AS m FROM vals)")
    space = []
    for e in (0.2, 0.1, 0.05):
        cte = f"""WITH lengths AS (SELECT max(pos) AS t FROM ({EV})), ns AS (SELECT DISTINCT t, greatest(1, t // share) AS n FROM lengths, (VALUES (100), (10), (1)) x(share)),
            levels AS (SELECT t, n, level, gamma, cap FROM ns, LATERAL ({_levels(e, 'ns.n')})), ones AS (SELECT pos, row_number() OVER (ORDER BY pos) AS r FROM ({ERR})),
            sizes AS (SELECT n, level, cap, count(*) FILTER (WHERE r % gamma = 0 AND ((pos - 1) // gamma + 1) * gamma >= t - n + 1) AS blocks FROM levels LEFT JOIN ones ON TRUE GROUP BY ALL)"""
        space.append(f"SELECT * FROM ({cte} SELECT {e}::DOUBLE AS eps, n, count(*)::INTEGER AS levels, sum(cap)::BIGINT AS words, sum(least(blocks, cap))::BIGINT AS held FROM sizes GROUP BY n)")
    summaries = [f"SELECT {e}::DOUBLE AS eps, count(*) FILTER (WHERE est > 0) AS counters, max(f - est) AS largest, min(f - est) AS least, sum(f)::BIGINT AS m FROM ({_compared(TOK, _summary(TOK, size))})" for e, size in ((0.02, 50), (0.01, 100), (0.005, 200), (0.002, 500))]
    sketches = []
    for e in (0.02, 0.005, 0.001):
        d, w = _dims(e, 0.01)
        sketches.append(f"SELECT {e}::DOUBLE AS eps, ({d} * {w})::BIGINT AS words, count(*) FILTER (WHERE est < freq) AS below, count(*) FILTER (WHERE est > freq + {e}::DOUBLE * (SELECT count(*) FROM ({TOK}))) AS \"over\" FROM ({_hist(TOK)}) h JOIN ({_points(TOK, _TEXT_KEY, e, 0.01)}) p ON h.item = p.item")
    states = [f"SELECT * FROM (WITH {_slide(TOK, e, 3, basic=True, tag='_b')}, {_slide(TOK, e, 3, tag='_e')} SELECT {e}::DOUBLE AS eps, (SELECT count(*) FROM f_b2) AS basic, (SELECT count(*) FROM f_e2) AS efficient, (SELECT size FROM k_e)::BIGINT AS most)" for e in (0.2, 0.05)]
    return {
        "sweep_ladder_error": " UNION ALL ".join(ladders),
        "sweep_ladder_space": " UNION ALL ".join(space),
        "sweep_summary_error": " UNION ALL ".join(summaries),
        "sweep_sketch_error": " UNION ALL ".join(sketches),
        "sweep_sliding_state": " UNION ALL ".join(states),
        "sweep_independent_merge": " UNION ALL ".join(f"SELECT * FROM ({_merge_costs(TOK, 200, p)})" for p in (2, 4, 8, 16)),
    }


def oracle_sql() -> dict[str, str]:
    return _methods() | _surrounding() | _experiments()
