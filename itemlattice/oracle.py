"""SQL for DuckDB that computes the same results in another way: bit strings over objects and recursive extension."""

from __future__ import annotations

EXAMPLE = "SELECT * FROM (VALUES (1,'A'),(1,'C'),(1,'D'),(2,'B'),(2,'C'),(2,'E'),(3,'A'),(3,'B'),(3,'C'),(3,'E'),(4,'B'),(4,'E'),(5,'A'),(5,'B'),(5,'C'),(5,'E')) v(oid, item)"
BRAND = "SELECT l_orderkey AS oid, p_brand AS item FROM lineitem JOIN part ON l_partkey = p_partkey"
NAME = "SELECT l_orderkey AS oid, p_name AS item FROM lineitem JOIN part ON l_partkey = p_partkey"
TYPE = "SELECT l_orderkey AS oid, p_type AS item FROM lineitem JOIN part ON l_partkey = p_partkey"
CUSTOMER = "SELECT o_custkey AS oid, p_brand AS item FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON o_orderkey = l_orderkey"
USER_DAY = "SELECT user_id * 100000 + date_diff('day', DATE '1970-01-01', CAST(ts AS DATE)) AS oid, event_type AS item FROM events"
TEXT = r"SELECT doc_id AS oid, unnest(list_distinct(regexp_extract_all(lower(text), '\p{L}+'))) AS item FROM documents"
RARE = f"SELECT oid, item FROM ({TEXT}) WHERE length(item) >= 8"
TAGS = "SELECT page_id AS oid, unnest(list_distinct(regexp_extract_all(lower(html), '<([a-z0-9]+)', 1))) AS item FROM pages"
SIGNS = "SELECT vec_id AS oid, 'd' || k AS item FROM (SELECT vec_id, unnest(embedding) AS value, generate_subscripts(embedding, 1) AS k FROM embeddings) WHERE value > 0.1"
CONVERSATIONS = r"""SELECT conv_id AS oid, 'role=' || role AS item FROM conversations UNION ALL SELECT conv_id, 'turns=' || CAST(floor(turn / 4) AS BIGINT) FROM conversations
UNION ALL SELECT conv_id, unnest(list_distinct(regexp_extract_all(lower(text), '\p{L}+'))) FROM conversations"""
LATE = f"""
SELECT * FROM (SELECT DISTINCT oid, item FROM ({BRAND}))
UNION ALL SELECT oid, 'ZZ' FROM (SELECT DISTINCT oid, item FROM ({BRAND})) WHERE item IN ('Brand#1', 'Brand#10', 'Brand#11') GROUP BY oid HAVING count(*) = 3
UNION ALL SELECT 10000000000 + i, unnest(['Brand#1', 'Brand#10', 'Brand#11', 'ZZ']) FROM range(80) r(i)
UNION ALL SELECT 10000000080 + i, unnest(['Brand#1', 'Brand#10', 'ZZ']) FROM range(60) r(i)
UNION ALL SELECT 10000000140 + i, unnest(['Brand#1', 'Brand#11', 'ZZ']) FROM range(60) r(i)
UNION ALL SELECT 10000000200 + i, unnest(['Brand#10', 'Brand#11', 'ZZ']) FROM range(60) r(i)
UNION ALL SELECT 10000000260 + i, 'ZZ' FROM range(60) r(i)"""


def census(width: int, flags: bool = False, objects: int | None = None) -> str:
    """The first ``width`` attributes of the census-like rows, and the nested flags."""
    yes = lambda c: f"CASE WHEN {c} THEN 'y' ELSE 'n' END"
    number = lambda c: f"CAST({c} AS BIGINT)"
    columns = {
        "region": "r_name",
        "nation": "n_name",
        "segment": "c_mktsegment",
        "ostatus": "o_orderstatus",
        "oprio": "o_orderpriority",
        "urgent": yes("o_orderpriority IN ('1-URGENT', '2-HIGH')"),
        "year": "year(o_orderdate)",
        "quarter": "quarter(o_orderdate)",
        "month": "month(o_orderdate)",
        "half": "CASE WHEN month(o_orderdate) <= 6 THEN 1 ELSE 2 END",
        "open": "CASE WHEN o_orderstatus = 'F' THEN 'n' ELSE 'y' END",
        "price4": number("floor(o_totalprice / 125000)"),
        "price10": number("floor(o_totalprice / 50000)"),
        "debt": yes("c_acctbal < 0"),
        "bal": number("floor(c_acctbal / 2500)"),
        "lines": "coalesce(n, 0)",
        "multi": yes("n > 1"),
        "anyr": "anyr",
        "anyo": "anyo",
        "qty": number("floor(q / 50)"),
        "brands": "nb",
        "suppliers": "ns",
        "maxdisc": "CASE WHEN md >= 0.05 THEN 'hi' ELSE 'lo' END",
        "highln": yes("ln >= 4"),
    }
    columns = dict(list(columns.items())[:width])
    if flags:
        columns |= {f"tp{k}": yes(f"o_totalprice >= {20000 * k}") for k in range(16)}
        columns |= {f"ab{k}": yes(f"c_acctbal >= {500 * k - 1000}") for k in range(14)}
        columns |= {f"yr{k}": yes(f"year(o_orderdate) >= {k}") for k in range(1995, 2000)}
        columns |= {f"q{k}": yes(f"coalesce(q, 0) >= {15 * k}") for k in range(8)}
        columns |= {f"n{k}": yes(f"coalesce(n, 0) >= {k}") for k in range(6)}
    items = ", ".join(f"'{name}=' || CAST({c} AS VARCHAR)" for name, c in columns.items())
    first = f"ORDER BY o_orderkey LIMIT {objects}" if objects else ""
    return f"""SELECT o_orderkey AS oid, unnest([{items}]) AS item FROM (SELECT * FROM orders {first})
JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey
LEFT JOIN (SELECT l_orderkey, count(*) AS n, count(DISTINCT l_suppkey) AS ns, sum(l_quantity) AS q, max(l_discount) AS md, count(DISTINCT p_brand) AS nb, max(l_linenumber) AS ln,
           max(CAST(l_returnflag = 'R' AS INT)) AS anyr, max(CAST(l_linestatus = 'O' AS INT)) AS anyo FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY l_orderkey) ON l_orderkey = o_orderkey"""


def mined(context: str, minsup: float | int, longest: int | None = None) -> str:
    """WITH clause: n, f (frequent items), l (frequent itemsets, up to ``longest`` items: items, bits, support) and fc (the closed ones), all over a context's SQL."""
    more = f" AND len(l.items) < {longest}" if longest else ""
    least = str(minsup) if isinstance(minsup, int) else f"greatest(1, ceil({minsup} * n - 1e-9))"
    return f"""WITH RECURSIVE
ctx AS MATERIALIZED (SELECT DISTINCT oid, CAST(item AS VARCHAR) AS item FROM ({context}) WHERE oid IS NOT NULL AND item IS NOT NULL),
objs AS MATERIALIZED (SELECT oid, row_number() OVER (ORDER BY oid) AS pos FROM (SELECT DISTINCT oid FROM ctx)),
n AS MATERIALIZED (SELECT count(*) AS n FROM objs),
thr AS MATERIALIZED (SELECT {least} AS t FROM n),
fi AS MATERIALIZED (SELECT item, count(*) AS support, row_number() OVER (ORDER BY item) AS idx FROM ctx GROUP BY item HAVING count(*) >= (SELECT t FROM thr)),
f AS MATERIALIZED (SELECT fi.item, fi.idx, fi.support, string_agg(CASE WHEN ctx.oid IS NULL THEN '0' ELSE '1' END, '' ORDER BY objs.pos)::BIT AS bits
      FROM fi CROSS JOIN objs LEFT JOIN ctx ON ctx.oid = objs.oid AND ctx.item = fi.item GROUP BY fi.item, fi.idx, fi.support),
l AS (SELECT [item] AS items, idx, bits, CAST(support AS BIGINT) AS support FROM f
      UNION ALL SELECT list_append(l.items, f.item), f.idx, l.bits & f.bits, CAST(bit_count(l.bits & f.bits) AS BIGINT) FROM l JOIN f ON f.idx > l.idx WHERE bit_count(l.bits & f.bits) >= (SELECT t FROM thr){more}),
fc AS MATERIALIZED (SELECT list(f.item ORDER BY f.item) AS items, b.bits, CAST(bit_count(b.bits) AS BIGINT) AS support FROM (SELECT DISTINCT bits FROM l) b JOIN f ON (b.bits & f.bits) = b.bits GROUP BY b.bits)
"""


_SET = "array_to_string(items, ',') AS itemset, CAST(len(items) AS BIGINT) AS size, support"


def frequent(context: str, minsup: float | int) -> str:
    return mined(context, minsup) + f"SELECT {_SET} FROM l"


def closed(context: str, minsup: float | int) -> str:
    return mined(context, minsup) + f"SELECT {_SET} FROM fc"


def maximal(context: str, minsup: float | int) -> str:
    return mined(context, minsup) + f"SELECT {_SET} FROM fc a WHERE NOT EXISTS (SELECT 1 FROM fc b WHERE len(b.items) > len(a.items) AND list_has_all(b.items, a.items))"


def generators(context: str, minsup: float | int) -> str:
    """Frequent itemsets without a proper subset (the empty one aside) of equal support, with their closures."""
    return mined(context, minsup) + f"""SELECT array_to_string(a.items, ',') AS generator, array_to_string(fc.items, ',') AS closure, CAST(len(a.items) AS BIGINT) AS size, a.support
FROM l a JOIN fc ON fc.bits = a.bits WHERE NOT EXISTS (SELECT 1 FROM l b WHERE b.bits = a.bits AND len(b.items) < len(a.items) AND list_has_all(a.items, b.items))"""


_RULE = """array_to_string(a.items, ',') AS antecedent, array_to_string(list_filter(b.items, lambda x: NOT list_contains(a.items, x)), ',') AS consequent, b.support,
b.support / (SELECT n FROM n) AS ratio, b.support / a.support AS confidence, CASE WHEN a.support = b.support THEN 'exact' ELSE 'approximate' END AS kind"""


def rules(context: str, minsup: float | int, minconf: tuple[int, int], sets: str = "l", where: str = "TRUE") -> str:
    """Rules between nested sets of ``l`` or ``fc`` whose confidence is at least minconf[0] / minconf[1]."""
    return mined(context, minsup) + f"SELECT {_RULE} FROM {sets} a JOIN {sets} b ON len(a.items) < len(b.items) AND list_has_all(b.items, a.items) WHERE b.support * {minconf[1]} >= a.support * {minconf[0]} AND {where}"


COVER = "NOT EXISTS (SELECT 1 FROM fc m WHERE len(m.items) > len(a.items) AND len(m.items) < len(b.items) AND list_has_all(m.items, a.items) AND list_has_all(b.items, m.items))"


def order(context: str, minsup: float | int, covers: bool = False) -> str:
    where = f"WHERE {COVER}" if covers else ""
    return mined(context, minsup) + f"SELECT array_to_string(a.items, ',') AS lower, array_to_string(b.items, ',') AS upper FROM fc a JOIN fc b ON len(a.items) < len(b.items) AND list_has_all(b.items, a.items) {where}"


def assigned(context: str, minsup: float | int) -> str:
    """Each object with the largest, then rarest, then first of the closed sets that it has."""
    return mined(context, minsup) + """, own AS (SELECT objs.oid, array_to_string(fc.items, ',') AS itemset, CAST(len(fc.items) AS BIGINT) AS size, fc.support FROM fc JOIN objs ON get_bit(fc.bits, CAST(objs.pos - 1 AS INTEGER)) = 1),
best AS (SELECT *, row_number() OVER (PARTITION BY oid ORDER BY size DESC, support, itemset) AS place FROM own)
"""


def counts(context: str, minsup: float | int, label: str) -> str:
    """One row: numbers of frequent and of closed itemsets."""
    return mined(context, minsup) + f"SELECT '{label}' AS workload, (SELECT count(*) FROM l) AS frequent, (SELECT count(*) FROM fc) AS closed"


def pseudo(context: str, minsup: float | int) -> str:
    """WITH clause of ``mined`` and pc (items, closure, support): the smallest sets towards a closure among those that hold the closure of each of their subsets or share it."""
    return mined(context, minsup) + """, l0 AS MATERIALIZED (SELECT l.items, l.bits, l.support, fc.items AS closure FROM l JOIN fc ON fc.bits = l.bits
  UNION ALL SELECT CAST([] AS VARCHAR[]), bits, support, items FROM fc WHERE support = (SELECT n FROM n)),
q AS MATERIALIZED (SELECT * FROM l0 q WHERE len(items) < len(closure) AND NOT EXISTS (SELECT 1 FROM l0 a WHERE len(a.items) < len(q.items) AND a.bits <> q.bits AND list_has_all(q.items, a.items) AND NOT list_has_all(q.items, a.closure))),
pc AS (SELECT items, closure, support FROM q WHERE NOT EXISTS (SELECT 1 FROM q p WHERE p.bits = q.bits AND len(p.items) < len(q.items) AND list_has_all(q.items, p.items)))
"""


_KEY = "array_to_string(items, ',')"
_WITHOUT = "list_transform(range(1, len(items) + 1), lambda i: array_to_string(list_concat(items[1:i - 1], items[i + 1:]), ','))"


def levels(context: str, minsup: float | int, longest: int | None = None) -> str:
    """WITH clause of ``mined`` and steps (run, level, candidates, after_subset_check, frequent, merged, kept) of both searches, by what each may join."""
    clause = mined(context, minsup, longest) + f""", lv AS MATERIALIZED (SELECT items, support, len(items) AS k, {_KEY} AS key FROM l),
again AS (SELECT DISTINCT s.key FROM (SELECT key, support, unnest({_WITHOUT}) AS sub FROM lv WHERE k > 1) s JOIN lv p ON p.key = s.sub WHERE p.support = s.support),
gen AS MATERIALIZED (SELECT * FROM lv WHERE key NOT IN (SELECT key FROM again)),
"""
    for run, sets, merges in (("apriori", "lv", "0"), ("generator_first", "gen", "count(*) FILTER (lv.support = c.least)")):
        clause += f"""{sets}_c AS MATERIALIZED (SELECT a.k + 1 AS k, list_append(a.items, b.items[b.k]) AS items FROM {sets} a JOIN {sets} b ON a.k = b.k AND array_to_string(a.items[1:a.k - 1], ',') = array_to_string(b.items[1:b.k - 1], ',') AND a.items[a.k] < b.items[b.k]),
{sets}_s AS MATERIALIZED (SELECT c.k, c.key, min(p.support) AS least FROM (SELECT k, {_KEY} AS key, unnest({_WITHOUT}) AS sub FROM {sets}_c) c JOIN {sets} p ON p.key = c.sub GROUP BY c.k, c.key HAVING count(*) = c.k),
{sets}_n AS (SELECT CAST(g.k AS INT) AS level, coalesce(j.n, 0) AS candidates, coalesce(s.n, 0) AS after_subset_check, coalesce(s.frequent, 0) AS frequent, coalesce(s.merged, 0) AS merged
  FROM (SELECT unnest(range(2, (SELECT max(k) + 2 FROM {sets}))) AS k) g LEFT JOIN (SELECT k, count(*) AS n FROM {sets}_c GROUP BY k) j USING (k)
  LEFT JOIN (SELECT c.k, count(*) AS n, count(lv.key) AS frequent, {merges} AS merged FROM {sets}_s c LEFT JOIN lv ON lv.key = c.key GROUP BY c.k) s USING (k)),
"""
    one = "SELECT '{}' AS run, 1 AS level, items, items, m, 0, m FROM (SELECT count(DISTINCT item) AS items FROM ctx), (SELECT count(*) AS m FROM f)"
    rest = "SELECT '{}', level, candidates, after_subset_check, frequent, merged, frequent - merged FROM {}_n"
    return clause + "steps(run, level, candidates, after_subset_check, frequent, merged, kept) AS MATERIALIZED (" + " UNION ALL ".join([one.format("apriori"), one.format("generator_first"), rest.format("apriori", "lv"), rest.format("generator_first", "gen")]) + ")\n"


def metrics(context: str, minsup: float | int) -> str:
    """Rows of the generator-first search, the closing pass included: what ``Run.metrics`` says but for the seconds."""
    return levels(context, minsup) + """, own AS (SELECT *, CAST(sum(CASE WHEN after_subset_check > 0 THEN 1 ELSE 0 END) OVER (ORDER BY level) AS INT) AS pass FROM steps WHERE run = 'generator_first'),
low AS (SELECT min(level) - 1 AS low FROM own WHERE merged > 0), need AS (SELECT sum(kept) AS need FROM own, low WHERE level >= low)
SELECT run, level, CAST(candidates AS BIGINT) AS candidates, CAST(after_subset_check AS BIGINT) AS after_subset_check, CAST(after_subset_check AS BIGINT) AS counted, CAST(frequent AS BIGINT) AS frequent, CAST(merged AS BIGINT) AS merged, CAST(kept AS BIGINT) AS kept, pass FROM own
UNION ALL SELECT 'generator_first', 0, 0, 0, 0, 0, 0, CAST(need AS BIGINT), (SELECT max(pass) + 1 FROM own) FROM need WHERE need > 0"""


def costs(context: str, minsup: float | int, label: str, most: int | None = None, longest: int | None = None) -> str:
    """A row for each of the two searches: passes, candidates counted, levels, merge size and sets; stopped before a level with over ``most`` candidates."""
    limit = most if most is not None else 1 << 60
    return levels(context, minsup, longest) + f""", cut AS (SELECT run, min(level) AS level FROM steps WHERE level > 1 AND after_subset_check > {limit} GROUP BY run),
own AS (SELECT steps.*, cut.level AS cut FROM steps LEFT JOIN cut ON cut.run = steps.run WHERE cut.level IS NULL OR steps.level < cut.level),
total AS (SELECT run, max(cut) IS NOT NULL AS capped, count(*) FILTER (after_subset_check > 0) AS passes, sum(after_subset_check) AS counted, count(*) FILTER (kept > 0) AS levels, coalesce(min(level) FILTER (merged > 0), 0) AS merge_size, sum(kept) AS kept FROM own GROUP BY run),
need AS (SELECT own.run, sum(own.kept) AS need FROM own JOIN total ON total.run = own.run WHERE merge_size > 0 AND own.level >= merge_size - 1 GROUP BY own.run)
SELECT '{label}' AS workload, {float(minsup)}::DOUBLE AS minsup, total.run, CASE WHEN capped THEN 'capped' ELSE 'complete' END AS status, CAST(passes + CASE WHEN coalesce(need, 0) > 0 THEN 1 ELSE 0 END AS BIGINT) AS passes, CAST(counted AS BIGINT) AS counted,
CAST(levels AS BIGINT) AS levels, CAST(merge_size AS BIGINT) AS merge_size, CAST(kept AS BIGINT) AS kept, CAST(CASE WHEN total.run = 'apriori' THEN kept ELSE (SELECT count(*) FROM fc) END AS BIGINT) AS sets FROM total LEFT JOIN need ON need.run = total.run"""


def functional(context: str, minsup: float) -> str:
    """Pairs of attributes (the part of an item before ``=``) each of whose frequent values has one value of the other in all its objects."""
    return f"""WITH ctx AS MATERIALIZED (SELECT DISTINCT oid, CAST(item AS VARCHAR) AS item FROM ({context}) WHERE item IS NOT NULL), n AS (SELECT count(DISTINCT oid) AS n FROM ctx),
f AS MATERIALIZED (SELECT item, split_part(item, '=', 1) AS name, count(*) AS support FROM ctx GROUP BY item HAVING count(*) >= ceil({minsup} * (SELECT n FROM n) - 1e-9)),
both_ AS (SELECT a.item, b.item AS other, count(*) AS n FROM ctx a JOIN ctx b ON a.oid = b.oid WHERE a.item IN (SELECT item FROM f) AND b.item IN (SELECT item FROM f) GROUP BY ALL),
fixed AS (SELECT f.name AS source, g.name AS target, count(DISTINCT f.item) AS n FROM both_ JOIN f ON f.item = both_.item AND f.support = both_.n JOIN f g ON g.item = both_.other WHERE f.name <> g.name GROUP BY ALL)
SELECT source, target, v.covered = (SELECT n FROM n) AS complete FROM fixed JOIN (SELECT name, count(*) AS n, sum(support) AS covered FROM f GROUP BY name) v ON v.name = source AND v.n = fixed.n"""


def all_tags(minsup: float) -> str:
    """Frequent sets of at most 20 tags, each counted over the distinct tag sets of the pages."""
    return f"""WITH c AS MATERIALIZED (SELECT DISTINCT oid, item FROM ({TAGS})), n AS (SELECT count(DISTINCT oid) AS n FROM c),
f AS MATERIALIZED (SELECT item, row_number() OVER (ORDER BY item) - 1 AS k FROM c GROUP BY item HAVING count(*) >= ceil({minsup} * (SELECT n FROM n) - 1e-9)),
o AS MATERIALIZED (SELECT has, count(*) AS n FROM (SELECT oid, bit_or(CAST(1 << k AS BIGINT)) AS has FROM c JOIN f USING (item) GROUP BY oid) GROUP BY has),
s AS (SELECT m.range AS mask, sum(o.n) AS support FROM range(1, CAST((SELECT 1 << count(*) FROM f) AS BIGINT)) m JOIN o ON (o.has & m.range) = m.range GROUP BY m.range HAVING sum(o.n) >= ceil({minsup} * (SELECT n FROM n) - 1e-9))
SELECT string_agg(item, ',' ORDER BY item) AS itemset, count(*) AS size, CAST(any_value(support) AS BIGINT) AS support FROM s JOIN f ON (mask & (1 << k)) <> 0 GROUP BY mask"""


def synthetic(size: int, pattern: int, items: int, objects: int, seed: int = 1, patterns: int = 200) -> str:
    """The seeded baskets of ``workloads.synthetic_baskets``: the same digests of the same strings."""
    u = lambda *keys: "(CAST('0x' || substr(md5(concat_ws(':', " + ", ".join([f"'{seed}'", *(f"CAST({k} AS VARCHAR)" for k in keys)]) + ")), 1, 8) AS BIGINT) / 4294967296.0::DOUBLE)"
    return f"""SELECT DISTINCT oid, 'i' || CAST(floor({u("'item'", "pattern", "k")} * {items}) AS BIGINT) AS item FROM (
SELECT oid, draw, pattern, unnest(range(1, greatest(1, CAST(floor({u("'length'", "pattern")} * {2 * pattern}) AS BIGINT)) + 1)) AS k FROM (
SELECT oid, draw, CAST(floor({u("'pattern'", "oid", "draw")} * {u("'pattern'", "oid", "draw")} * {patterns}) AS BIGINT) AS pattern FROM (SELECT range AS oid, unnest(range(1, {max(1, round(size / pattern)) + 1})) AS draw FROM range({objects})))) WHERE {u("'keep'", "oid", "draw", "k")} < 0.9"""
