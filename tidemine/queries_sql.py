"""SQL for DuckDB that gives the rows of the registered queries."""

from __future__ import annotations

ORDER_LINES = "lineitem JOIN orders ON l_orderkey = o_orderkey"
PERIOD = "((year(o_orderdate) - 1995) // 2)"
WORDS = "list_filter(string_split_regex(lower({}), '[^a-z]+'), lambda x: length(x) >= 4)"


#: Workload, threshold, and a level beyond the last with candidates, for the level-wise scans as the threshold falls.
SCANNED = (("w1", 0.02, 4), ("w1", 0.01, 4), ("w1", 0.005, 5), ("w2", 0.02, 4), ("w2", 0.01, 4), ("w4", 0.008, 3), ("w4", 0.0065, 3), ("w4", 0.005, 3))
#: For each workload: transaction id, item, two order columns, and where from.
TALL = {
    "w1": f"SELECT CAST(l_orderkey AS VARCHAR) tx_id, p_brand item, o_orderdate o0, o_orderkey o1 FROM {ORDER_LINES} JOIN part ON l_partkey = p_partkey",
    "w2": f"SELECT CAST(l_orderkey AS VARCHAR) tx_id, CAST(s_nationkey AS VARCHAR) item, o_orderdate o0, o_orderkey o1 FROM {ORDER_LINES} JOIN supplier ON l_suppkey = s_suppkey",
    "w3": f"SELECT o_custkey || '-' || {PERIOD} tx_id, p_name item, {PERIOD} o0, o_custkey o1 FROM {ORDER_LINES} JOIN part ON l_partkey = p_partkey",
    "w4": f"SELECT o_custkey || '-' || {PERIOD} tx_id, CAST(l_partkey AS VARCHAR) item, {PERIOD} o0, o_custkey o1 FROM {ORDER_LINES}",
    "w5": "SELECT l_orderkey || '-' || l_linenumber tx_id, unnest(['rf=' || l_returnflag, 'ls=' || l_linestatus, 'disc=' || CAST(round(l_discount * 100) AS INT), 'tax=' || CAST(round(l_tax * 100) AS INT), 'yr=' || year(l_shipdate), 'ty=' || p_type]) item, l_shipdate o0, l_orderkey o1, l_linenumber o2 FROM lineitem JOIN part ON l_partkey = p_partkey",
    "w6": "SELECT user_id || '-' || CAST(CAST(ts AS DATE) AS VARCHAR) tx_id, event_type item, CAST(ts AS DATE) o0, user_id o1 FROM events",
    "w7": f"SELECT CAST(doc_id AS VARCHAR) tx_id, unnest(list_distinct(w)) item, doc_id o0, doc_id o1 FROM (SELECT doc_id, {WORDS.format('text')} w FROM documents)",
    "w8": f"SELECT CAST(conv_id AS VARCHAR) tx_id, unnest(list_distinct(w)) item, conv_id o0, conv_id o1 FROM (SELECT conv_id, {WORDS.format("string_agg(text, ' ' ORDER BY turn)")} w FROM conversations GROUP BY conv_id)",
}


def base(w: str) -> str:
    """WITH entries: t (tx_index, tx_id, item), distinct."""
    third = ", min(o2)" if w == "w5" else ""
    return f"raw AS ({TALL[w]}), tx AS (SELECT tx_id, row_number() OVER (ORDER BY min(o0), min(o1){third}, tx_id) tx_index FROM raw GROUP BY tx_id), t AS (SELECT DISTINCT tx_index, tx_id, item FROM raw JOIN tx USING (tx_id) WHERE item IS NOT NULL)"


def printed(w: str) -> str:
    return f"WITH {base(w)} SELECT tx_index, tx_id, string_agg(item, '|' ORDER BY item) itemset FROM t GROUP BY tx_index, tx_id"


def _ppb(sigma: float) -> int:
    return round(sigma * 10**9)


def large(w: str, sigma: float, size: int, only: str = "true") -> str:
    """WITH entries up to ``frequent`` (itemset, size, support_count, support), by self-joins over large items; of the transactions ``only``."""
    ppb = _ppb(sigma)
    out = f"{base(w)}, n AS (SELECT count(*) n FROM tx WHERE {only}), f AS (SELECT item, count(*) c FROM t WHERE {only} GROUP BY item HAVING count(*) * 1000000000 >= {ppb} * (SELECT n FROM n)), u AS (SELECT tx_index, item FROM t SEMI JOIN f USING (item) WHERE {only})"
    parts = ["SELECT item itemset, 1 size, c support_count FROM f"]
    for k in range(2, size + 1):
        joins = "u a1 " + " ".join(f"JOIN u a{j} ON a{j}.tx_index = a1.tx_index AND a{j}.item > a{j - 1}.item" for j in range(2, k + 1))
        key = " || '|' || ".join(f"a{j}.item" for j in range(1, k + 1))
        parts.append(f"SELECT {key} itemset, {k} size, count(*) support_count FROM {joins} GROUP BY itemset HAVING count(*) * 1000000000 >= {ppb} * (SELECT n FROM n)")
    return f"{out}, frequent AS (SELECT itemset, size, support_count, CAST(support_count AS DOUBLE) / (SELECT n FROM n) support FROM ({' UNION ALL '.join(parts)}))"


def levels(w: str, sigma: float, size: int) -> str:
    """WITH entries up to ``levels`` (level, candidates): the items, pairs of large items, and larger sets all of whose parts are large."""
    parts = ["SELECT 1 AS level, count(DISTINCT item) candidates FROM t", "SELECT 2, count(*) * (count(*) - 1) // 2 FROM frequent WHERE size = 1"]
    for k in range(3, size + 1):
        sets = f"(SELECT string_split(itemset, '|') p FROM frequent WHERE size = {k - 1})"
        joined = f"SELECT list_append(a.p, b.p[{k - 1}]) v FROM {sets} a JOIN {sets} b ON a.p[1:{k - 2}] = b.p[1:{k - 2}] AND a.p[{k - 1}] < b.p[{k - 1}]"
        whole = " AND ".join(f"list_concat(v[1:{j}], v[{j + 2}:{k}]) IN (SELECT p FROM {sets})" for j in range(k - 2))
        parts.append(f"SELECT {k}, count(*) FROM ({joined}) WHERE {whole}")
    return f"{large(w, sigma, size)}, every AS ({' UNION ALL '.join(parts)}), levels AS (SELECT * FROM every WHERE candidates > 0)"


def rules(w: str, sigma: float, size: int, confidence: float) -> str:
    """WITH entries up to ``rules``."""
    return (
        f"{large(w, sigma, size)}, z AS (SELECT *, string_split(itemset, '|') items FROM frequent WHERE size > 1), "
        "m AS (SELECT z.*, unnest(range(1, (1 << size) - 1)) mask FROM z), "
        "s AS (SELECT *, array_to_string(list_filter(items, lambda x, i: (mask >> (i - 1)) & 1 = 1), '|') antecedent, array_to_string(list_filter(items, lambda x, i: (mask >> (i - 1)) & 1 = 0), '|') consequent FROM m), "
        "r AS (SELECT antecedent, consequent, s.support_count, s.support, CAST(s.support_count AS DOUBLE) / a.support_count confidence FROM s JOIN frequent a ON a.itemset = antecedent), "
        f"rules AS (SELECT * FROM r WHERE confidence >= {confidence})"
    )


#: WITH entries r (from_tx, ppb): a threshold for each year of the orders; and p (n): how many orders there are up to the end of each month.
YEARS = "y AS (SELECT year(o_orderdate) k, count(*) n, count(*) FILTER (o_orderpriority = '1-URGENT') urgent FROM orders GROUP BY k), r AS (SELECT CAST(sum(n) OVER (ORDER BY k) - n + 1 AS BIGINT) from_tx, CAST(greatest(1, urgent * 50000000 // n) AS BIGINT) ppb FROM y)"
MONTHS = "p AS (SELECT CAST(sum(count(*)) OVER (ORDER BY date_trunc('month', o_orderdate)) AS BIGINT) n FROM orders GROUP BY date_trunc('month', o_orderdate))"


def _guarantee(largest: int, only: str = "true") -> str:
    return (
        f"WITH {YEARS}, {MONTHS}, e AS (SELECT from_tx, ppb, lead(from_tx, 1, 1000000000000) OVER (ORDER BY from_tx) nxt FROM r WHERE {only}), "
        "c AS (SELECT n, least(nxt - 1, n) - from_tx + 1 cnt, max(ppb) OVER (PARTITION BY n ORDER BY from_tx ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) ceil FROM e JOIN p ON from_tx <= n), "
        f"s AS (SELECT n, CAST(sum(cnt * ceil) AS BIGINT) total FROM c GROUP BY n) SELECT n, CAST(total AS DOUBLE) / (n * 1000000000) ceiling_average, CAST(total + CAST({largest + 1} AS BIGINT) * 1000000000 AS DOUBLE) / (n * 1000000000) guaranteed FROM s"
    )


def _slack() -> str:
    """The thresholds supplied leg by leg: v and c are what was supplied so far, and for how many transactions."""
    total = "CAST(coalesce(list_sum(list_transform(range(1, len(v) + 1), lambda j: c[j] * greatest({}, list_max(v[j:])))), 0) AS BIGINT)"
    return (
        f"WITH RECURSIVE {YEARS}, l AS (SELECT row_number() OVER (ORDER BY from_tx) k, from_tx, ppb goal, ppb * 9 // 10 low, from_tx - 1 past, lead(from_tx, 1, (SELECT count(*) FROM orders) + 1) OVER (ORDER BY from_tx) nxt FROM r), "
        "s(k, v, c, f, g) AS (SELECT CAST(0 AS BIGINT), CAST([] AS BIGINT[]), CAST([] AS BIGINT[]), CAST([] AS BIGINT[]), CAST([] AS BIGINT[]) UNION ALL "
        "SELECT k, list_concat(v, CASE WHEN met THEN [goal] WHEN x < nxt - 1 THEN [low, goal] ELSE [low] END), list_concat(c, CASE WHEN met THEN [nxt - from_tx] WHEN x < nxt - 1 THEN [x - past, nxt - 1 - x] ELSE [nxt - 1 - past] END), "
        "list_concat(f, CASE WHEN met OR x >= nxt - 1 THEN [from_tx] ELSE [from_tx, x + 1] END), list_concat(g, CASE WHEN met OR x >= nxt - 1 THEN [goal] ELSE [goal, goal] END) "
        f"FROM (SELECT l.*, v, c, f, g, past > 0 AND {total.format(0)} + 11000000000 <= goal * past met, greatest(past + 1, ({total.format('low')} - past * low + 11000000000 + goal - low - 1) // (goal - low)) x FROM s JOIN l ON l.k = s.k + 1)) "
        "SELECT unnest(f) from_tx, unnest(g) user_ppb, unnest(v) supplied_ppb FROM (SELECT * FROM s ORDER BY k DESC LIMIT 1)"
    )


def _crossings() -> str:
    need = "(total - past * low + {} * CAST(1000000000 AS BIGINT))"
    rows = " UNION ALL ".join(f"SELECT 'from ' || from_tx || '{name}' leg, CAST(greatest(past + 1, ceil(CAST({need.format(extra)} AS DOUBLE) / (ppb - low))) AS BIGINT) n FROM w" for name, extra in (("", 11), (", no size term", 0)))
    return (
        f"WITH {YEARS}, e AS (SELECT from_tx, ppb, lead(from_tx) OVER (ORDER BY from_tx) - from_tx cnt FROM r), "
        "h AS (SELECT a.from_tx, b.cnt, max(b.ppb) OVER (PARTITION BY a.from_tx ORDER BY b.from_tx ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) ceil FROM e a JOIN e b ON b.from_tx < a.from_tx), "
        "w AS (SELECT e.from_tx, any_value(ppb) ppb, any_value(ppb) * 9 // 10 low, e.from_tx - 1 past, CAST(coalesce(sum(h.cnt * ceil), 0) AS BIGINT) total FROM e LEFT JOIN h ON h.from_tx = e.from_tx GROUP BY e.from_tx) " + rows
    )


def _example(thresholds: tuple[float, ...]) -> str:
    """Items and pairs of a first pass that never prunes, at the end of each of three thresholds."""
    a, b, c = map(_ppb, thresholds)
    return (
        f"WITH {base('w6')}, n AS (SELECT count(*) n, count(*) // 3 n1, 2 * count(*) // 3 n2 FROM tx), q AS (SELECT unnest([n1, n2, n]) q FROM n), "
        "occ AS (SELECT tx_index, item, row_number() OVER (PARTITION BY item ORDER BY tx_index) c FROM t), "
        f"p AS (SELECT a.tx_index i, a.item x, b.item y, a.c ca, b.c cb, CASE WHEN i <= n1 THEN {a} WHEN i <= n2 THEN {b} ELSE {c} END s, "
        f"CASE WHEN i - 1 <= n1 THEN {a} * (i - 1) WHEN i - 1 <= n2 THEN {max(a, b)} * n1 + {b} * (i - 1 - n1) ELSE {max(a, b, c)} * n1 + {max(b, c)} * (n2 - n1) + {c} * (i - 1 - n2) END past FROM occ a JOIN occ b ON a.tx_index = b.tx_index AND a.item < b.item, n), "
        "first AS (SELECT x, y, min(i) e FROM p WHERE ca > 1 AND cb > 1 AND ca * 1000000000 >= s * i AND cb * 1000000000 >= s * i GROUP BY x, y), "
        "entered AS (SELECT p.x, p.y, e, least(past // 1000000000 + 1, ca - 1, cb - 1) missed FROM first JOIN p ON p.x = first.x AND p.y = first.y AND p.i = e) "
        "SELECT CAST(q AS BIGINT) at_tx, item itemset, CAST(0 AS BIGINT) missed_max, min(tx_index) entered_at, count(*) seen FROM t JOIN q ON tx_index <= q GROUP BY q, item UNION ALL "
        "SELECT CAST(q AS BIGINT), p.x || '|' || p.y, CAST(missed AS BIGINT), e, count(*) FROM entered JOIN p ON p.x = entered.x AND p.y = entered.y AND p.i >= e JOIN q ON p.i <= q GROUP BY q, p.x, p.y, e, missed"
    )


def _pairs(w: str, sigma: float) -> str:
    """WITH entries up to ``entered`` pairs (x, y, e, missed) of a first pass that never prunes."""
    p = _ppb(sigma)
    return (
        f"{base(w)}, occ AS (SELECT tx_index, item, row_number() OVER (PARTITION BY item ORDER BY tx_index) c FROM t), "
        "p AS (SELECT a.tx_index i, a.item x, b.item y, a.c ca, b.c cb FROM occ a JOIN occ b ON a.tx_index = b.tx_index AND a.item < b.item), "
        f"first AS (SELECT x, y, min(i) e FROM p WHERE ca > 1 AND cb > 1 AND ca * 1000000000 >= {p} * i AND cb * 1000000000 >= {p} * i GROUP BY x, y), "
        f"entered AS (SELECT p.x, p.y, e, least(({p} * (e - 1)) // 1000000000 + 1, ca - 1, cb - 1) missed FROM first JOIN p ON p.x = first.x AND p.y = first.y AND p.i = e)"
    )


def _triples(w: str, sigma: float) -> str:
    p = _ppb(sigma)
    fits = " AND ".join(f"{a}.i > {a}.e AND ({a}.missed + {a}.s) * 1000000000 >= {p} * {a}.i" for a in ("a", "b", "c"))
    return (
        f"WITH {_pairs(w, sigma)}, q AS (SELECT p.i, p.x, p.y, e, missed, row_number() OVER (PARTITION BY p.x, p.y ORDER BY p.i) s FROM p JOIN entered ON p.x = entered.x AND p.y = entered.y AND p.i >= e), "
        "tri AS (SELECT a.item x, b.item y, c.item z, a.tx_index i FROM t a JOIN t b ON a.tx_index = b.tx_index AND a.item < b.item JOIN t c ON b.tx_index = c.tx_index AND b.item < c.item), "
        f"fit AS (SELECT a.x, a.y, c.y z, a.i, least(({p} * (a.i - 1)) // 1000000000 + 2, a.missed + a.s - 1, b.missed + b.s - 1, c.missed + c.s - 1) m FROM q a JOIN q b ON a.i = b.i AND a.x = b.x JOIN q c ON a.i = c.i AND a.y = c.x AND b.y = c.y WHERE {fits}), "
        "first3 AS (SELECT x, y, z, min(i) e, arg_min(m, i) missed FROM fit GROUP BY x, y, z) "
        "SELECT f.x || '|' || f.y || '|' || f.z itemset, count(*) seen, e entered_at, missed missed_max FROM first3 f JOIN tri ON tri.x = f.x AND tri.y = f.y AND tri.z = f.z AND tri.i >= e GROUP BY itemset, e, missed"
    )


def oracle_sql(mined: dict[str, tuple[float, int]], low: dict[str, tuple[str, float, int]]) -> dict[str, str]:
    out: dict[str, str] = {}
    for w, (s, k) in mined.items():
        answer = f"WITH {large(w, s, k)} SELECT itemset, size, support_count, support FROM frequent"
        out[f"baskets_{w}"] = printed(w)
        for name in ("levelwise", "mine", "interleaved"):
            out[f"{name}_{w}"] = answer
        if w in ("w1", "w6"):
            out[f"builtin_tree_{w}"] = answer
        if w in ("w1", "w2", "w6", "w7"):
            out[f"mine_exact_{w}"] = out[f"mine_segment_{w}"] = answer
        if w in ("w1", "w2", "w5", "w6", "w7"):
            out[f"interval_audit_{w}"] = f"WITH {large(w, s, k)} SELECT itemset, support_count n_true, true inside FROM frequent"
    for w in ("w1", "w6"):
        out[f"lattice_singletons_{w}"] = f"WITH {base(w)} SELECT item itemset, count(*) seen, min(tx_index) entered_at, CAST(0 AS BIGINT) missed_max FROM t GROUP BY item"
        out[f"lattice_pairs_noprune_{w}"] = f"WITH {_pairs(w, 0.02)} SELECT p.x || '|' || p.y itemset, count(*) seen, e entered_at, missed missed_max FROM entered JOIN p ON p.x = entered.x AND p.y = entered.y AND p.i >= e GROUP BY itemset, e, missed"
    out["lattice_triples_noprune_w6"] = _triples("w6", 0.02)
    for w, c in (("w1", 0.1), ("w2", 0.2), ("w6", 0.2)):
        out[f"rules_exact_{w}"] = f"WITH {rules(w, *mined[w], c)} SELECT antecedent, consequent, support_count, support, confidence FROM rules"
    out["rules_topk"] = f"WITH {rules('w6', *mined['w6'], 0.0)}, k AS (SELECT antecedent, consequent, confidence, CAST(row_number() OVER (PARTITION BY antecedent ORDER BY confidence DESC, consequent) AS INT) place FROM rules) SELECT * FROM k WHERE place <= 3"
    out["rules_by_consequent"] = f"WITH {rules('w2', *mined['w2'], 0.2)} SELECT consequent, count(*) n_rules, max(confidence) best FROM rules GROUP BY consequent"
    out["large_by_size"] = f"WITH {large('w5', *mined['w5'])} SELECT size, count(*) n_large FROM frequent GROUP BY size"
    out["alloc_by_threshold"] = " UNION ALL ".join(f"(WITH {base('w4')}, c AS (SELECT item, count(*) n FROM t GROUP BY item HAVING count(*) * 1000000000 >= {_ppb(s)} * (SELECT count(*) FROM tx)) SELECT CAST({s} AS DOUBLE) threshold, count(*) singles, count(*) * (count(*) - 1) // 2 pairs FROM c)" for s in (0.008, 0.005, 0.001))
    out["rescan_w6"] = " UNION ALL ".join(f"(WITH {large('w6', s, 5)} SELECT CAST({s} AS DOUBLE) threshold, count(*) n_large FROM frequent)" for s in (0.3, 0.1, 0.02))
    for name, (w, sigma, size) in low.items():
        answer = f"WITH {large(w, sigma, size)} SELECT itemset, size, support_count, support FROM frequent"
        out[f"mine_{name}"] = out[f"mine_segment_{name}"] = out[f"levelwise_{name}"] = answer
    for name in ("mine_auto", "mine_slack", "mine_forward", "mine_waves"):
        out[f"{name}_w1"] = out["mine_w1"]
    out["alloc_levelwise"] = f"WITH {levels('w5', 0.05, 4)} SELECT CAST(level AS INT) AS level, CAST(candidates AS BIGINT) candidates FROM levels"
    out["scans_by_threshold"] = " UNION ALL ".join(f"(WITH {levels(w, s, k)} SELECT '{w}' workload, CAST({s} AS DOUBLE) threshold, CAST(count(*) AS DOUBLE) scans, CAST(sum(candidates) AS BIGINT) itemsets FROM levels)" for w, s, k in SCANNED)
    out["candidate_pairs"] = f"WITH {large('w1', 0.01, 1)} SELECT count(*) singles, count(*) * (count(*) - 1) // 2 pairs FROM frequent"
    out["tall_items"] = f"WITH {base('w6')} SELECT tx_index, item FROM t"
    drawn = "CAST('0x' || substr(md5(CAST(tx_index AS VARCHAR) || '-0'), 1, 8) AS BIGINT) % 1000000 < 300000"
    out["sampling_w1"] = f"WITH {large('w1', 0.01, 4, drawn)} SELECT itemset, size, support_count, support FROM frequent"
    out["sink_lattice"] = out["lattice_singletons_w6"]
    out["sink_rules"] = out["rules_exact_w6"]
    keys = [" || '|' || ".join(f"a{j}.item" for j in range(1, k + 1)) for k in range(1, 6)]
    joins = ["t a1 " + " ".join(f"JOIN t a{j} ON a{j}.tx_index = a1.tx_index AND a{j}.item > a{j - 1}.item" for j in range(2, k + 1)) for k in range(1, 6)]
    out["bruteforce_w6"] = f"WITH {base('w6')} " + " UNION ALL ".join(f"SELECT {key} itemset, {k} size, count(*) n_true FROM {join} GROUP BY itemset" for k, (key, join) in enumerate(zip(keys, joins, strict=True), 1))
    out["slack_schedule"] = _slack()
    out["worked_example"] = _example((0.3, 0.9, 0.5))
    out["ceiling_steps"] = f"WITH {YEARS} SELECT from_tx, CAST(coalesce(lead(from_tx) OVER (ORDER BY from_tx) - 1, (SELECT count(*) FROM orders)) AS BIGINT) to_tx, ppb sigma_ppb, max(ppb) OVER (ORDER BY from_tx ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) ceil_ppb FROM r"
    out["guarantee_constant"] = _guarantee(10, "from_tx = 1")
    out["guarantee_changing"] = _guarantee(10)
    out["crossings"] = _crossings()
    out["attached_thresholds"] = f"WITH {base('w1')}, r(from_tx, sigma_ppb) AS (VALUES (1, 7500000), (500, 12500000), (1000, 10000000)), e AS (SELECT from_tx, CAST(sigma_ppb AS BIGINT) sigma_ppb, lead(from_tx, 1, 1000000000) OVER (ORDER BY from_tx) nxt FROM r) SELECT sigma_ppb, count(*) n, min(tx_index) first_tx, max(tx_index) last_tx FROM tx JOIN e ON tx_index >= from_tx AND tx_index < nxt GROUP BY sigma_ppb"
    return out

