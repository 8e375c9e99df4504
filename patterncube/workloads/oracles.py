"""SQL of the same answers for another engine, made from template and settings without using the engine's own code."""

from __future__ import annotations

#: (sid, v: symbols, m: measure) of each sequence set.
SETS = {
    "letters": "SELECT doc_id AS sid, list_transform(regexp_extract_all(text, '[A-Za-z]+'), lambda w: lower(left(w, 1))) AS v, n_chars::BIGINT AS m FROM documents",
    "words": "SELECT doc_id AS sid, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^ \\t\\n\\r]+') AS v, 1 AS m FROM documents",
    "user_types": "SELECT user_id AS sid, list(event_type ORDER BY ts, event_id) AS v, sum(value::DECIMAL(18,4)) AS m FROM events GROUP BY 1",
    "user_large": "SELECT user_id AS sid, list(value > 50 ORDER BY ts, event_id) AS v, sum(value::DECIMAL(18,4)) AS m FROM events GROUP BY 1",
    "user_gaps": "SELECT user_id AS sid, list(CASE WHEN event_type <> 'view' THEN event_type END ORDER BY ts, event_id) AS v, sum(value::DECIMAL(18,4)) AS m FROM events GROUP BY 1",
    "supp_discounts": "SELECT l_suppkey AS sid, list(l_discount ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey, l_extendedprice) AS v, sum(l_quantity::DECIMAL(18,2)) AS m FROM lineitem GROUP BY 1",
    "user_keys": "SELECT user_id AS sid, list((props->>'$.k')::INT ORDER BY ts, event_id) AS v, sum(value::DECIMAL(18,4)) AS m FROM events GROUP BY 1",
    "order_flags": "SELECT l_orderkey AS sid, list(l_returnflag ORDER BY l_linenumber, l_shipdate, l_partkey, l_suppkey, l_extendedprice) AS v, sum(l_extendedprice::DECIMAL(18,2)) AS m FROM lineitem GROUP BY 1",
    "order_brands": "SELECT l_orderkey AS sid, list(p_brand ORDER BY l_linenumber, l_shipdate, l_partkey, l_suppkey, l_extendedprice) AS v, sum(l_extendedprice::DECIMAL(18,2)) AS m FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1",
    "cust_priority": "SELECT o_custkey AS sid, list(o_orderpriority ORDER BY o_orderdate, o_orderkey) AS v, sum(o_totalprice::DECIMAL(18,2)) AS m FROM orders GROUP BY 1",
    "cust_nations": "SELECT o_custkey AS sid, list(n_name ORDER BY o_orderdate, o_orderkey, l_shipdate, l_linenumber, l_partkey, l_suppkey, l_extendedprice) AS v, sum(l_extendedprice::DECIMAL(18,2)) AS m FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey GROUP BY 1",
    "supp_flags": "SELECT l_suppkey AS sid, list(l_returnflag || l_linestatus ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey, l_extendedprice) AS v, sum(l_quantity::DECIMAL(18,2)) AS m FROM lineitem GROUP BY 1",
    "page_tags": "SELECT page_id AS sid, list_transform(regexp_extract_all(html, '<([a-zA-Z][a-zA-Z0-9]*)', 1), lambda w: lower(w)) AS v, 1 AS m FROM pages",
    "chat_roles": "SELECT conv_id AS sid, list(role ORDER BY turn, role) AS v, 1 AS m FROM conversations GROUP BY 1",
}
HASH = "(('0x' || substr(md5('42|' || sid), 1, 13))::BIGINT / 4503599627370496.0)"


def cols(t: str) -> list[str]:
    return [c.lower() for c in dict.fromkeys(t)]


def ctes(set_: str, t: str, where: str = "TRUE", v: str = "v") -> str:
    """s: sequences; o: occurrences (sid, m, u, bindings, pos); d: different patterns of each sequence."""
    ties = " AND ".join([f"p{t.index(c)} = p{i}" for i, c in enumerate(t) if t.index(c) < i] + [f"p{i} IS NOT NULL" for i in range(len(t))])
    at = ", ".join(f"v[i + {i}] AS p{i}" for i in range(len(t)))
    bound = ", ".join(f"p{t.index(c.upper())} AS {c}" for c in cols(t))
    body = SETS[set_] if v == "v" else f"SELECT sid, {v} AS v, m FROM ({SETS[set_]})"
    return f"""s AS ({body}),
w AS (SELECT sid, m, i AS pos, {at} FROM s, unnest(range(1, greatest(len(v) - {len(t) - 1}, 0) + 1)) AS r(i)),
o AS (SELECT sid, m, pos, {bound} FROM w WHERE {ties}),
d AS (SELECT DISTINCT sid, m, {HASH} AS u, {', '.join(cols(t))} FROM o WHERE {where})"""


def cuboid(set_: str, t: str, value: str = "count(*)::BIGINT", where: str = "TRUE", having: str = "TRUE", v: str = "v") -> str:
    g = ", ".join(cols(t))
    return f"WITH {ctes(set_, t, where, v)} SELECT {g}, {value} AS value FROM d GROUP BY {g} HAVING {having}"


def sigma(xi: float) -> str:
    return f"(SELECT ceil({xi} * count(*) - 1e-9)::BIGINT FROM s WHERE len(v) > 0)"


#: Cut-offs of each rule for a family of cells: from p-values by hits (cum) and cells by hits (hist).
CUTOFFS = {
    "cell": "coalesce(max(j) FILTER (WHERE low <= 1 - theta), -1) AS kp, coalesce(min(j) FILTER (WHERE up <= 1 - theta), any_value(sg) + 1) AS ka FROM cum, th",
    "bonferroni": "coalesce(max(j) FILTER (WHERE low <= (1 - theta) / m), -1) AS kp, coalesce(min(j) FILTER (WHERE up <= (1 - theta) / m), any_value(sg) + 1) AS ka FROM cum, th, (SELECT greatest(count(*), 1) AS m FROM c)",
    "fdr": """coalesce(max(k) FILTER (WHERE low <= below / m * (1 - theta)), -1) AS kp, coalesce(min(k) FILTER (WHERE up <= above / m * (1 - theta)), any_value(sg) + 1) AS ka
  FROM (SELECT k, n.sg, CASE WHEN k >= n.sg THEN 1 ELSE low END AS low, CASE WHEN k > n.sg THEN 0 ELSE up END AS up, sum(cells) OVER (ORDER BY k) AS below, sum(cells) OVER (ORDER BY k DESC) AS above, sum(cells) OVER () AS m
        FROM (SELECT k, count(*) AS cells FROM c GROUP BY k) CROSS JOIN n LEFT JOIN cum ON j = k), th""",
}


def verdicts(set_: str, t: str, x: float, xi: float, eps: float, theta: float = 0.95, alpha: float = 0.95, family: str = "cell") -> str:
    """CTEs ending in ``q``: every cell with k, u_max, estimate, upsilon, verdict. Tails are summed, beta areas integrated."""
    g = ", ".join(cols(t))
    return f"""{ctes(set_, t)},
n AS (SELECT {sigma(xi)} AS sg),
th AS (SELECT {theta} AS theta),
tail AS (SELECT sg, j, exp(lgamma(sg + 1) - lgamma(j + 1) - lgamma(sg - j + 1) + j * ln({x}) + (sg - j) * ln(1 - {x})) AS p FROM n, unnest(range(0, sg + 1)) AS r(j)),
cum AS (SELECT sg, j, sum(p) OVER (ORDER BY j) AS low, sum(p) OVER (ORDER BY j DESC) AS up FROM tail),
c AS (SELECT {g}, count(*)::BIGINT AS k, max(u) AS u_max FROM d WHERE u <= {x} GROUP BY {g}),
cut AS (SELECT any_value(sg) AS sg, {CUTOFFS[family]}),
e AS (SELECT *, CASE WHEN k <= 1 THEN k::DOUBLE ELSE (k - 1) / u_max END AS estimate FROM c, cut),
b AS (SELECT *, (k - 1) / ((1 + {eps}) * estimate) AS lo, least((k - 1) / ((1 - {eps}) * estimate), 1) AS hi, estimate - k + 1 AS bb FROM e WHERE k >= ka),
f AS (SELECT {g}, sum(CASE WHEN q IN (0, 600) THEN 1 WHEN mod(q, 2) = 1 THEN 4 ELSE 2 END * exp((k - 1) * ln(greatest(lo + (hi - lo) * q / 600.0, 1e-300)) + (bb - 1) * ln(greatest(1 - (lo + (hi - lo) * q / 600.0), 1e-300))
     + lgamma(k + bb) - lgamma(k) - lgamma(bb))) * any_value(hi - lo) / 1800.0 AS upsilon FROM b, unnest(range(0, 601)) AS r(q) GROUP BY {g}),
q AS (SELECT {', '.join('e.' + c for c in cols(t))}, k, u_max, sg, kp, estimate, upsilon,
      CASE WHEN k <= kp THEN 'pruned' WHEN k < ka THEN 'undecided' WHEN upsilon >= {alpha} THEN 'estimated' ELSE 'imprecise' END AS verdict
      FROM e LEFT JOIN f USING ({g}))"""


def result(set_: str, t: str, x: float, xi: float, eps: float, family: str = "cell", alpha: float = 0.95) -> str:
    """CTEs ending in ``res``: icebergs with value and is_exact, as the sampled method answers."""
    g = ", ".join(cols(t))
    return f"""{verdicts(set_, t, x, xi, eps, alpha=alpha, family=family)},
truth AS (SELECT {g}, count(*)::BIGINT AS value FROM d GROUP BY {g}),
res AS (SELECT {g}, estimate AS value, FALSE AS is_exact, verdict, k FROM q WHERE verdict = 'estimated'
  UNION ALL SELECT {', '.join('truth.' + c for c in cols(t))}, value::DOUBLE, TRUE, coalesce(verdict, 'unseen'), coalesce(k, 0)
  FROM truth LEFT JOIN q USING ({g}), cut WHERE value >= cut.sg AND (verdict IN ('undecided', 'imprecise') OR (cut.kp < 0 AND (verdict IS NULL OR verdict NOT IN ('estimated', 'pruned')))))"""


def progressive(set_: str, t: str, rates: tuple[float, float], xi: float, eps: float) -> str:
    """The icebergs of two looks at growing samples, the significance divided between them."""
    g, theta = ", ".join(cols(t)), 1 - (1 - 0.95) / len(rates)
    looks = ",\n".join(f"look{i} AS (WITH {verdicts(set_, t, x, xi, eps, theta)} SELECT {g}, estimate, verdict FROM q)" for i, x in enumerate(rates))
    last = f"(WITH {verdicts(set_, t, rates[-1], xi, eps, theta)} SELECT any_value(sg) AS sg, any_value(kp) AS kp FROM cut)"
    return f"""WITH {looks},
rest AS (SELECT * FROM look1 ANTI JOIN (SELECT * FROM look0 WHERE verdict IN ('estimated', 'pruned')) USING ({g})),
decided AS (SELECT {g} FROM look0 WHERE verdict IN ('estimated', 'pruned') UNION ALL SELECT {g} FROM rest WHERE verdict IN ('estimated', 'pruned')),
open AS (SELECT {g} FROM rest WHERE verdict IN ('undecided', 'imprecise')),
truth AS ({cuboid(set_, t)}), cut AS {last}
SELECT {g}, round(estimate, 6) AS value, FALSE AS is_exact FROM look0 WHERE verdict = 'estimated'
UNION ALL SELECT {g}, round(estimate, 6), FALSE FROM rest WHERE verdict = 'estimated'
UNION ALL SELECT {g}, value::DOUBLE, TRUE FROM truth SEMI JOIN open USING ({g}), cut WHERE value >= sg AND kp >= 0
UNION ALL SELECT {g}, value::DOUBLE, TRUE FROM truth ANTI JOIN decided USING ({g}), cut WHERE value >= sg AND kp < 0"""


#: Normal quantiles of 0.95 and 0.975.
Z95, Z975 = 1.6448536269514722, 1.959963984540054


def measured(set_: str, t: str, agg: str, x: float, threshold: float, eps: float, least: int = 30) -> str:
    """SUM or AVG icebergs from a sample at significance 0.95 and confidence 0.95; cells that it does not decide exactly."""
    g = ", ".join(cols(t))
    est, se, exact = {
        "sum": (f"s / {x}", f"sqrt(q2 * (1 - {x})) / {x}", "sum(m)::DOUBLE"),
        "avg": ("s / k", f"sqrt(greatest(0, q2 - s * s / k) / greatest(1, k - 1)) * sqrt((1 - {x}) / k)", "sum(m)::DOUBLE / count(*)"),
    }[agg]
    return f"""WITH {ctes(set_, t)},
h AS (SELECT {g}, count(*) AS k, sum(m::DOUBLE) AS s, sum(m::DOUBLE * m::DOUBLE) AS q2 FROM d WHERE u <= {x} GROUP BY {g}),
e AS (SELECT {g}, k, {est} AS est, {se} AS se FROM h),
v AS (SELECT *, CASE WHEN k < {least} THEN 'undecided' WHEN est + {Z95} * se < {threshold} THEN 'pruned' WHEN est - {Z95} * se < {threshold} THEN 'undecided' WHEN {Z975} * se <= {eps} * est THEN 'estimated' ELSE 'imprecise' END AS verdict FROM e),
truth AS (SELECT {g}, {exact} AS value FROM d GROUP BY {g})
SELECT {g}, round(est, 3) AS value, FALSE AS is_exact FROM v WHERE verdict = 'estimated'
UNION ALL SELECT {g}, round(value, 3), TRUE FROM truth ANTI JOIN (SELECT * FROM v WHERE verdict IN ('estimated', 'pruned')) USING ({g}) WHERE value >= {threshold}"""


def _unit(text: str) -> str:
    return f"(('0x' || substr(md5({text}), 1, 13))::BIGINT / 4503599627370496.0)"


def _symbol(domain: int, beta: float, draw: str) -> str:
    """A symbol by a power law of exponent beta from a draw in [0, 1)."""
    weight = [1.0 / (k + 1) ** beta for k in range(domain)]
    cuts, run = [], 0.0
    for w in weight[:-1]:
        run += w / sum(weight)
        cuts.append(repr(run))
    return f"len(list_filter([{', '.join(cuts)}], lambda c: c <= {draw}))::INT"


def generated(n: int, length: int, domain: int, beta: float) -> str:
    """The generator's sequences with md5 draws: seeds 7 for lengths and 8 for symbols."""
    size = f"{length // 2} + floor({_unit("'7|' || id")} * {length + 1})::BIGINT"
    symbol = _symbol(domain, beta, _unit("'8|' || id || '/' || i"))
    return f"SELECT id AS sid, list({symbol} ORDER BY i) AS v, 1 AS m FROM range({n}) AS a(id), unnest(range(1, {size} + 1)) AS b(i) GROUP BY id"


def supplied(length: int, domain: int, beta: float) -> str:
    """The lines of each supplier in sequences of ``length``; the symbol is the class of the part, a draw by its key with seed 8."""
    symbol = _symbol(domain, beta, _unit("'8|' || l_partkey"))
    order = ", ".join(f"{c} NULLS FIRST" for c in ("l_shipdate", "l_orderkey", "l_linenumber", "l_partkey"))
    lines = f"SELECT l_suppkey, l_partkey, row_number() OVER (PARTITION BY l_suppkey ORDER BY {order}) AS i FROM lineitem"
    return f"SELECT concat_ws('/', l_suppkey, (i - 1) // {length}) AS sid, list(CASE WHEN l_partkey IS NOT NULL THEN {symbol} END ORDER BY i) AS v, 1 AS m FROM ({lines}) GROUP BY 1"
