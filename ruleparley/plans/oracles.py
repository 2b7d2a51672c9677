"""DuckDB SQL for the registry's queries, put together per fixture."""

from __future__ import annotations

from ruleparley.plans.runs import Fixture

PTYPE = "SELECT DISTINCT l_orderkey AS tid, {item} AS item FROM lineitem JOIN part ON l_partkey = p_partkey WHERE {item} IS NOT NULL"


def _items(f: Fixture) -> str:
    """SELECT of (tid, key, item), distinct."""
    if f.name in ("order_ptype", "order_brand"):
        item = {"order_ptype": "p_type", "order_brand": "p_brand"}[f.name]
        rows = PTYPE.format(item=item)
        if f.placement in ("nation", "region", "customer"):
            key = {"nation": "c_nationkey", "region": "n_regionkey", "customer": "c_custkey"}[f.placement]
            return f"SELECT tid, {key} AS key, item FROM ({rows}) JOIN orders ON tid = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey"
        return f"SELECT tid, tid AS key, item FROM ({rows})"
    if f.name == "line_attr":
        return """SELECT DISTINCT tid, key, item FROM (
            SELECT tid, key, unnest(['rf=' || l_returnflag, 'ls=' || l_linestatus, 'q=' || ceil(l_quantity / 10)::INT, 'd=' || round(l_discount * 100)::INT]) AS item
            FROM (SELECT *, row_number() OVER () AS tid, l_orderkey AS key FROM lineitem))"""
    if f.name == "order_attr":
        return """SELECT tid, tid AS key, unnest(['st=' || o_orderstatus, 'pr=' || o_orderpriority, 'sg=' || c_mktsegment, 'rg=' || n_regionkey, 'yr=' || year(o_orderdate)]) AS item
            FROM (SELECT o_orderkey AS tid, * FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey)"""
    if f.name == "user_day":
        return "SELECT DISTINCT user_id || '/' || ts::DATE AS tid, user_id AS key, event_type AS item FROM events"
    if f.name == "doc_words":
        key = f.placement if f.placement in ("lang", "source") else "doc_id"
        return f"SELECT DISTINCT doc_id AS tid, {key} AS key, unnest(regexp_extract_all(lower(coalesce(text, '')), '[^\\s[:punct:]]+')) AS item FROM documents"
    if f.name == "embed_sign":
        return """SELECT tid, key, 'e' || lpad((i - 1)::VARCHAR, 2, '0') AS item
            FROM (SELECT vec_id AS tid, label AS key, unnest(embedding)::DOUBLE AS v, generate_subscripts(embedding, 1) AS i FROM embeddings) WHERE v > 0.1"""
    if f.name == "page_tags":
        return "SELECT DISTINCT page_id AS tid, page_id AS key, unnest(regexp_extract_all(lower(html), '<([a-z][a-z0-9]*)', 1)) AS item FROM pages"
    if f.name == "customer_brand":
        return "SELECT DISTINCT o_custkey AS tid, o_custkey AS key, p_brand AS item FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey"
    if f.name == "conv_words":
        return "SELECT DISTINCT conv_id AS tid, conv_id AS key, unnest(regexp_extract_all(lower(coalesce(text, '')), '[^\\s[:punct:]]+')) AS item FROM conversations"
    if f.name == "kv_events":
        return "SELECT DISTINCT user_id || '/' || ts::DATE AS tid, user_id AS key, 'k=' || (props->>'$.k') AS item FROM events WHERE (props->>'$.k') IS NOT NULL"
    raise ValueError(f.name)


def _site(f: Fixture, key: str = "key") -> str:
    if f.placement == "skew65":
        return f"(CASE WHEN {key} % 128 < 64 THEN {key} % 128 ELSE 64 END)::VARCHAR"
    if f.placement == "one":
        return "'0'"
    if f.placement.startswith("hash"):
        return f"({key} % {f.placement[4:]})::VARCHAR"
    return f"{key}::VARCHAR"


def _contexts(f: Fixture) -> str:
    """Baskets that may be empty."""
    if f.name == "doc_words":
        key = f.placement if f.placement in ("lang", "source") else "doc_id"
        return f"SELECT doc_id AS tid, {_site(f, key)} AS site FROM documents"
    if f.name == "embed_sign":
        return f"SELECT vec_id AS tid, {_site(f, 'label')} AS site FROM embeddings"
    return "SELECT DISTINCT tid, site FROM tx"


def base(f: Fixture) -> str:
    """CTEs: tx (tid, site, item), ctx (tid, site), sites (site, d), tot (total, n)."""
    return f"""raw AS ({_items(f)}),
tx AS MATERIALIZED (SELECT tid, {_site(f)} AS site, item FROM raw),
ctx AS ({_contexts(f)}),
sites AS MATERIALIZED (SELECT site, count(*)::BIGINT AS d FROM ctx GROUP BY site),
tot AS (SELECT sum(d)::BIGINT AS total, count(*)::BIGINT AS n FROM sites)"""


COLS = "abcd"


def levels(f: Fixture) -> str:
    """CTEs: f1..f4 frequent sets, c1..c4 candidates, sets and cands with level, cand, l."""
    depth = min(4, f.max_len or 4)
    keep = f"HAVING 100 * count(*) >= {f.support} * (SELECT total FROM tot)"
    out = [base(f), "c1 AS (SELECT DISTINCT item AS a FROM tx)", f"f1 AS MATERIALIZED (SELECT item AS a, count(*)::BIGINT AS s FROM tx GROUP BY item {keep})"]
    out.append("t1 AS MATERIALIZED (SELECT tid, site, item FROM tx WHERE item IN (SELECT a FROM f1))")
    for k in range(2, depth + 1):
        cols = COLS[:k]
        if k == 2:
            out.append("c2 AS (SELECT x.a, y.a AS b FROM f1 x JOIN f1 y ON x.a < y.a)")
        else:
            head, last = cols[: k - 2], cols[k - 2]
            same = " AND ".join(f"x.{c} = y.{c}" for c in head)
            others = []
            for i, gone in enumerate(head):
                rest = [c for c in cols if c != gone]
                src = {**{c: f"x.{c}" for c in cols[: k - 1]}, cols[k - 1]: f"y.{last}"}
                others.append(f"JOIN f{k - 1} z{i} ON " + " AND ".join(f"z{i}.{COLS[j]} = {src[c]}" for j, c in enumerate(rest)))
            out.append(f"c{k} AS (SELECT {', '.join(f'x.{c}' for c in cols[: k - 1])}, y.{last} AS {cols[k - 1]} FROM f{k - 1} x JOIN f{k - 1} y ON {same} AND x.{last} < y.{last} {' '.join(others)})")
        joins = "t1 t_a " + " ".join(f"JOIN t1 t_{c} ON t_{c}.tid = t_a.tid AND t_{c}.item > t_{p}.item" for p, c in zip(cols, cols[1:], strict=False))
        out.append(f"f{k} AS MATERIALIZED (SELECT {', '.join(f't_{c}.item AS {c}' for c in cols)}, count(*)::BIGINT AS s FROM {joins} GROUP BY ALL {keep})")
    name = lambda k: " || '|' || ".join(COLS[:k])
    out.append("sets AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT {k} AS level, {name(k)} AS cand, [{', '.join(COLS[:k])}] AS l, s FROM f{k}" for k in range(1, depth + 1)) + ")")
    out.append("cands AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT {k} AS level, {name(k)} AS cand, [{', '.join(COLS[:k])}] AS l FROM c{k}" for k in range(1, depth + 1)) + ")")
    return ",\n".join(out)


def counted(f: Fixture) -> str:
    """CTE counts (level, cand, site, x), x > 0, of all candidates."""
    depth = min(4, f.max_len or 4)
    parts = ["SELECT 1 AS level, item AS cand, site, count(*)::BIGINT AS x FROM tx GROUP BY ALL"]
    for k in range(2, depth + 1):
        cols = COLS[:k]
        joins = " ".join(f"JOIN t1 t_{c} ON t_{c}.item = c.{c}" + (f" AND t_{c}.tid = t_a.tid" if c != "a" else "") for c in cols)
        parts.append(f"SELECT {k} AS level, {' || chr(124) || '.join(f'c.{c}' for c in cols)} AS cand, t_a.site, count(*)::BIGINT AS x FROM c{k} c {joins} GROUP BY ALL")
    return "counts AS MATERIALIZED (" + " UNION ALL ".join(parts) + ")"


def baskets_long(f: Fixture) -> str:
    return f"WITH {base(f)} SELECT tid::VARCHAR AS tid, site, count(*) OVER (PARTITION BY tid, site) AS n_items, item FROM tx"


def baskets_by_size(f: Fixture) -> str:
    """Baskets and item occurrences per site and basket size."""
    return f"""WITH {base(f)}, per AS (SELECT ctx.site, ctx.tid, count(tx.item)::BIGINT AS n_items FROM ctx LEFT JOIN tx ON tx.tid = ctx.tid GROUP BY ALL)
SELECT site, n_items, count(*)::BIGINT AS baskets FROM per GROUP BY ALL"""


def site_sizes(f: Fixture) -> str:
    return f"WITH {base(f)} SELECT site, d FROM sites"


def local_support(f: Fixture, level: int) -> str:
    return f"WITH {levels(f)}, {counted(f)} SELECT site, cand AS itemset, x FROM counts WHERE level = {level}"


def candidates(f: Fixture, level: int) -> str:
    return f"WITH {levels(f)} SELECT cand AS itemset FROM cands WHERE level = {level}"


def frequent(f: Fixture, support: bool = True) -> str:
    return f"WITH {levels(f)} SELECT cand AS itemset{', s AS support' if support else ''} FROM sets"


def rules(f: Fixture, num: int = 1, den: int = 2, support: bool = True) -> str:
    counts = ", a.s AS ante_support, w.s AS support" if support else ""
    return f"""WITH {levels(f)}
SELECT a.cand AS antecedent, array_to_string(list_filter(w.l, lambda i: NOT list_contains(a.l, i)), '|') AS consequent{counts}
FROM sets w JOIN sets a ON a.level < w.level AND list_has_all(w.l, a.l) WHERE {den} * w.s >= {num} * a.s"""


def cost_all_counts(f: Fixture) -> str:
    return f"""WITH {levels(f)} SELECT level::INT AS level, count(*)::BIGINT AS candidates, count(*)::BIGINT * (SELECT n FROM tot) AS messages,
4 * count(*)::BIGINT * (SELECT n FROM tot) AS bytes FROM cands GROUP BY level"""


def cost_polling(f: Fixture) -> str:
    return f"""WITH {levels(f)}, {counted(f)},
polled AS (SELECT DISTINCT level, cand FROM counts JOIN sites USING (site) WHERE 100 * x >= {f.support} * d)
SELECT level::INT AS level, count(*)::BIGINT AS polled, 2 * ((SELECT n FROM tot) - 1) * count(*)::BIGINT AS messages, 8 * ((SELECT n FROM tot) - 1) * count(*)::BIGINT AS bytes
FROM polled GROUP BY level"""


def level_facts(f: Fixture) -> str:
    return f"""WITH {levels(f)}, {counted(f)},
polled AS (SELECT level, count(DISTINCT cand) AS k FROM counts JOIN sites USING (site) WHERE 100 * x >= {f.support} * d GROUP BY level),
hit AS (SELECT level, count(*) AS k FROM sets GROUP BY level)
SELECT c.level::INT AS level, c.candidates, coalesce(polled.k, 0)::BIGINT AS polled, coalesce(hit.k, 0)::BIGINT AS frequent
FROM (SELECT level, count(*)::BIGINT AS candidates FROM cands GROUP BY level) c LEFT JOIN polled USING (level) LEFT JOIN hit USING (level)"""


def probabilities(f: Fixture, level: int) -> str:
    return f"""WITH {levels(f)}, {counted(f)},
per AS (SELECT k.cand, count(*) FILTER (100 * x >= {f.support} * d)::BIGINT AS a FROM (SELECT * FROM cands WHERE level = {level}) k
LEFT JOIN counts c ON c.level = k.level AND c.cand = k.cand LEFT JOIN sites USING (site) GROUP BY k.cand)
SELECT sum(a)::BIGINT AS pairs_above, count(*)::BIGINT * (SELECT n FROM tot) AS pairs, count(*) FILTER (a > 0)::BIGINT AS potential, count(*)::BIGINT AS candidates FROM per"""


def influences(f: Fixture, level: int) -> str:
    return f"""WITH {levels(f)}, {counted(f)}, c AS (SELECT cand, site, x, d FROM counts JOIN sites USING (site) WHERE level = {level})
SELECT k.cand AS itemset, k.site, round(sum(abs(k.x - l.x * k.d / l.d)), 4) AS influence FROM c k JOIN c l ON l.cand = k.cand AND l.site <> k.site GROUP BY ALL"""


def said_in_rounds(support: int, rounds: int, schedule: str) -> list[str]:
    """CTEs said1.. of the messages up to each round, on dense (level, cand, site, x, d), said0 and tot."""
    out = []
    loudest = "QUALIFY row_number() OVER (PARTITION BY q.level, q.cand ORDER BY rating DESC, q.site) = 1" if schedule == "strongest" else ""
    for r in range(1, rounds + 1):
        p = r - 1
        out.append(f"board{p} AS MATERIALIZED (SELECT level, cand, sum(x)::BIGINT AS s, sum(d)::BIGINT AS g FROM said{p} GROUP BY ALL)")
        side = f"(b.g IS NOT NULL AND 100 * b.s >= {support} * b.g)"
        mine = f"((100 * coalesce(b.s, 0) - {support} * coalesce(b.g, 0)) * q.d + (100 * q.x - {support} * q.d) * ((SELECT total FROM tot) - coalesce(b.g, 0)) >= 0)"
        out.append(f"""said{r} AS MATERIALIZED (SELECT * FROM said{p} UNION ALL
(SELECT {r}, q.level, q.cand, q.site, q.x, q.d, abs(q.x - coalesce(b.s * q.d / b.g, 0))::DOUBLE AS rating FROM dense q LEFT JOIN board{p} b ON b.level = q.level AND b.cand = q.cand
WHERE {side} <> {mine} AND NOT EXISTS (SELECT 1 FROM said{p} o WHERE o.level = q.level AND o.cand = q.cand AND o.site = q.site) {loudest}))""")
    return out


def negotiation(f: Fixture, rounds: int = 8, schedule: str = "unlimited") -> str:
    """CTEs: dense counts of active candidates, and said (round, level, cand, site, x, d, rating) of rounds."""
    out = [levels(f), counted(f)]
    out.append(f"active AS (SELECT DISTINCT level, cand FROM counts JOIN sites USING (site) WHERE 100 * x >= {f.support} * d)")
    out.append("""dense AS MATERIALIZED (SELECT a.level, a.cand, s.site, coalesce(c.x, 0)::BIGINT AS x, s.d FROM active a CROSS JOIN sites s
LEFT JOIN counts c ON c.level = a.level AND c.cand = a.cand AND c.site = s.site)""")
    out.append("said0 AS (SELECT 0 AS round, level, cand, site, x, d, 0.0::DOUBLE AS rating FROM dense WHERE false)")
    out += said_in_rounds(f.support, rounds, schedule)
    out.append(f"said AS (SELECT * FROM said{rounds})")
    return ",\n".join(out)


def ledger_in_rounds(f: Fixture, rounds: int = 8, schedule: str = "unlimited") -> str:
    return f"WITH {negotiation(f, rounds, schedule)} SELECT round::INT AS round, level::INT AS level, site, cand AS itemset, x, round(rating, 6) AS rating FROM said"


def first_guess(f: Fixture) -> str:
    return f"WITH {negotiation(f, 1)} SELECT level::INT AS level, site, cand AS itemset, x FROM said"


def second_board(f: Fixture) -> str:
    return f"WITH {negotiation(f, 1)} SELECT level::INT AS level, cand AS itemset, sum(x)::BIGINT AS s, sum(d)::BIGINT AS d_g, count(*)::BIGINT AS n_g FROM said GROUP BY ALL"


def worked_example(word: str = "as", rounds: int = 8) -> str:
    """Messages on one word at the languages' sites, support 1/2, strongest voice first; each site speaks once, so as many rounds as languages are enough."""
    said = said_in_rounds(50, rounds, "strongest")
    held = f"list_contains(regexp_extract_all(lower(coalesce(text, '')), '[^\\s[:punct:]]+'), '{word}')"
    return f"""WITH dense AS MATERIALIZED (SELECT 1 AS level, '0' AS cand, lang AS site, count(*) FILTER ({held})::BIGINT AS x, count(*)::BIGINT AS d FROM documents GROUP BY lang),
tot AS (SELECT sum(d)::BIGINT AS total, count(*)::BIGINT AS n FROM dense),
said0 AS (SELECT 0 AS round, level, cand, site, x, d, 0.0::DOUBLE AS rating FROM dense WHERE false),
{", ".join(said)}
SELECT round::INT AS round, site, x FROM said{rounds}"""


def cost_in_rounds(f: Fixture, rounds: int = 8, schedule: str = "unlimited") -> str:
    """Messages and bytes a level, finishing counts too; 6 bytes each."""
    return f"""WITH {negotiation(f, rounds, schedule)},
done AS (SELECT level, count(*) AS k FROM sets GROUP BY level),
used AS (SELECT said.level, count(*) AS m, count(sets.cand) AS on_frequent FROM said LEFT JOIN sets ON sets.level = said.level AND sets.cand = said.cand GROUP BY said.level)
SELECT u.level::INT AS level, (m + coalesce(k, 0) * (SELECT n FROM tot) - on_frequent)::BIGINT AS messages, (6 * (m + coalesce(k, 0) * (SELECT n FROM tot) - on_frequent))::BIGINT AS bytes
FROM used u LEFT JOIN done USING (level)"""


def wasted(f: Fixture) -> str:
    away = f"abs(x / d - {f.support} / 100.0::DOUBLE)"
    up = f"(100 * x >= {f.support} * d)"
    return f"""WITH {negotiation(f)}
SELECT level::INT AS level, count(*)::BIGINT AS wasted, count(*) FILTER ({up})::BIGINT AS strengthening, count(*) FILTER (NOT {up})::BIGINT AS weakening,
round(avg({away}) FILTER ({up}), 9) AS strong_distance, round(avg({away}) FILTER (NOT {up}), 9) AS weak_distance
FROM said WHERE NOT EXISTS (SELECT 1 FROM sets WHERE sets.level = said.level AND sets.cand = said.cand) GROUP BY level"""


def utilisation(f: Fixture, size: int = 96) -> str:
    """Buffers of unlimited rounds: one group of messages a level, round and site; finishing counts are a round of their own."""
    return f"""WITH {negotiation(f)},
told AS (SELECT level, round, site, count(*) AS m FROM said GROUP BY ALL),
done AS (SELECT level, count(*) AS k FROM sets GROUP BY level),
heard AS (SELECT said.level, site, count(*) AS m FROM said JOIN sets ON sets.level = said.level AND sets.cand = said.cand GROUP BY ALL),
final AS (SELECT done.level, 0 AS round, sites.site, k - coalesce(m, 0) AS m FROM done CROSS JOIN sites LEFT JOIN heard ON heard.level = done.level AND heard.site = sites.site),
boxes AS (SELECT 6 * m AS used, ceil(6 * m / {size}.0)::BIGINT AS n FROM (SELECT * FROM told UNION ALL SELECT * FROM final)),
twice AS (SELECT coalesce(sum(c), 0)::BIGINT AS duplicates FROM (SELECT count(*) AS c FROM said GROUP BY level, round, cand) WHERE c > 1)
SELECT sum(n)::BIGINT AS buffers, sum(used)::BIGINT AS used, duplicates, round(sum(used)::DOUBLE / (sum(n) * {size}), 9) AS utilisation FROM boxes, twice GROUP BY duplicates"""


def top_rules(f: Fixture, k: int = 10) -> str:
    return f"""WITH {levels(f)},
found AS (SELECT a.l AS ante, w.l AS whole, list_filter(w.l, lambda i: NOT list_contains(a.l, i)) AS consequent, a.s AS sa, w.s AS sw
FROM sets w JOIN sets a ON a.level < w.level AND list_has_all(w.l, a.l) WHERE 2 * w.s >= a.s)
SELECT array_to_string(ante, '|') AS antecedent, array_to_string(consequent, '|') AS consequent, sw AS support, round(sw / sa, 6) AS confidence,
round((sw / sa) / (c.s / total), 6) AS lift, round(sw / total - sa / total * c.s / total, 9) AS leverage
FROM found JOIN sets c ON c.l = consequent, tot ORDER BY sw / sa DESC, sw DESC, ante, whole LIMIT {k}"""


def baseline_cuts(name: str, sites: tuple[int, ...], supports: tuple[int, ...]) -> str:
    """Messages and bytes of both baselines, summed over the levels, for each number of sites and support."""
    parts = []
    for n in sites:
        for support in supports:
            f = Fixture(name, f"hash{n}", support)
            total = f"SELECT {n}::INT AS n_sites, {support}::INT AS support, sum(candidates)::BIGINT AS candidates, sum(frequent)::BIGINT AS frequent"
            every = f"{total}, 'all_counts' AS method, ({n} * sum(candidates))::BIGINT AS messages, (4 * {n} * sum(candidates))::BIGINT AS bytes"
            polled = f"{total}, 'polling_site' AS method, (2 * ({n} - 1) * sum(polled))::BIGINT AS messages, (8 * ({n} - 1) * sum(polled))::BIGINT AS bytes"
            parts += [f"{every} FROM ({level_facts(f)})", f"{polled} FROM ({level_facts(f)})"]
    return " UNION ALL ".join(parts)


def polled_rules(f: Fixture) -> str:
    """Rules that some site with the antecedent finds confident."""
    return f"""WITH {levels(f)}, {counted(f)}
SELECT DISTINCT a.cand AS antecedent, w.cand AS whole FROM sets w JOIN sets a ON a.level < w.level AND list_has_all(w.l, a.l)
JOIN counts cw ON cw.level = w.level AND cw.cand = w.cand JOIN counts ca ON ca.level = a.level AND ca.cand = a.cand AND ca.site = cw.site
WHERE 2 * cw.x >= ca.x"""


NO_DIFFERENCE = "SELECT 0::BIGINT AS missing, 0::BIGINT AS extra"
NO_VIOLATIONS = "SELECT 0::BIGINT AS violations"
CONFIDENCE_EXAMPLES = "SELECT * FROM (VALUES ('below everywhere', 0::BIGINT, 0::BIGINT), ('above everywhere', 1::BIGINT, 1::BIGINT)) t(\"case\", messages, confident)"
