"""DuckDB SQL that answers the registered queries in another way: key joins, recursion, and its own HTML tokenizer."""

from __future__ import annotations

# The shape of the organisation forest, as in sources.relational.
ORG = """
counts AS (SELECT (SELECT count(*) FROM supplier) AS ns, (SELECT count(*) FROM part) AS np),
knobs AS (SELECT ns, np, CAST(ceil(0.4 * ns) AS BIGINT) AS r, CAST(ceil(0.05 * np) AS BIGINT) AS d0 FROM counts),
org AS (
  SELECT 'manager' AS tag, s_suppkey AS k, CASE WHEN s_suppkey >= r THEN 'manager' END AS ptag, CASE WHEN s_suppkey >= r THEN (s_suppkey - r) // 3 END AS pk FROM supplier, knobs
  UNION ALL SELECT 'department', p_partkey, CASE WHEN p_partkey < d0 THEN 'manager' ELSE 'department' END, CASE WHEN p_partkey < d0 THEN p_partkey % ns ELSE (p_partkey - d0) // 3 END FROM part, knobs
  UNION ALL SELECT 'employee', c_custkey, CASE WHEN c_custkey % 33 = 0 THEN 'manager' ELSE 'department' END, CASE WHEN c_custkey % 33 = 0 THEN (c_custkey // 33) % ns ELSE c_custkey % np END FROM customer, knobs
  UNION ALL SELECT 'email', c_custkey, 'employee', c_custkey FROM customer WHERE c_mktsegment = 'BUILDING'
  UNION ALL SELECT 'email', p_partkey, 'department', p_partkey FROM part WHERE p_size <= 16
),
up AS (
  SELECT tag, k, ptag AS dptag, ptag AS atag, pk AS ak, 1 AS hops FROM org WHERE ptag IS NOT NULL
  UNION ALL SELECT up.tag, up.k, up.dptag, o.ptag, o.pk, hops + 1 FROM up JOIN org o ON o.tag = up.atag AND o.k = up.ak WHERE o.ptag IS NOT NULL
)"""

#: Fanouts and root shares of the generator sweep.
SHAPES = ((2, 0.4), (3, 0.1), (5, 0.4), (10, 1.0))


def shaped(fanout: int, root_share: float) -> str:
    return ORG.replace("// 3", f"// {fanout}").replace("0.4 *", f"{root_share} *")


HTML = r"""
clean AS (
  SELECT page_id AS doc, regexp_replace(regexp_replace(regexp_replace(html, '<!--.*?-->', '', 'gs'), '<![dD][^>]*>', '', 'g'), '(<script[^>]*>|<style[^>]*>).*?(</script>|</style>)', '\1\2', 'gs') AS t FROM pages
),
lists AS (SELECT doc, regexp_extract_all(t, '<[^<>]*>|[^ \t\r\n<>]+') AS x FROM clean),
tokens AS (SELECT doc, unnest(x) AS tok, unnest(range(1, len(x) + 1)) AS pos FROM lists),
total AS (SELECT doc, max(pos) AS last FROM tokens GROUP BY doc),
tags AS (
  SELECT doc, pos, tok, lower(regexp_extract(tok, '^</?([A-Za-z][A-Za-z0-9]*)', 1)) AS tag,
    CASE WHEN tok LIKE '</%' THEN -1 WHEN lower(regexp_extract(tok, '^<([A-Za-z]+)', 1)) IN ('br', 'meta', 'hr', 'img', 'link', 'input') THEN 0 ELSE 1 END AS dir
  FROM tokens WHERE tok LIKE '<%'
),
depth AS (SELECT *, sum(dir) OVER (PARTITION BY doc, tag ORDER BY pos) AS run FROM tags WHERE dir <> 0),
keyed AS (SELECT *, run + CASE WHEN dir = -1 THEN 1 ELSE 0 END AS at_depth FROM depth),
paired AS (SELECT *, lead(pos) OVER w AS close, lead(dir) OVER w AS next_dir FROM keyed WINDOW w AS (PARTITION BY doc, tag, at_depth ORDER BY pos)),
opens AS (SELECT doc, tag, tok, pos, CASE WHEN next_dir = -1 THEN close END AS close FROM paired WHERE dir = 1),
article_end AS (SELECT doc, max(pos) AS at FROM tags WHERE tag = 'article' AND dir = -1 GROUP BY doc),
implied AS (SELECT o.doc, o.pos, a.at + row_number() OVER (PARTITION BY o.doc ORDER BY o.pos DESC) - 1 AS e FROM opens o JOIN article_end a USING (doc) WHERE o.close IS NULL AND o.tag IN ('p', 'b')),
shift AS (SELECT a.doc, a.at, count(i.pos) AS n FROM article_end a LEFT JOIN implied i USING (doc) GROUP BY a.doc, a.at),
moved AS (
  SELECT o.doc, o.tag, o.tok, o.pos + CASE WHEN s.at IS NOT NULL AND o.pos >= s.at THEN s.n ELSE 0 END AS s,
    CASE WHEN i.e IS NOT NULL THEN i.e WHEN o.close IS NOT NULL THEN o.close + CASE WHEN s.at IS NOT NULL AND o.close >= s.at THEN s.n ELSE 0 END END AS e,
    t.last + coalesce(s.n, 0) AS last
  FROM opens o JOIN total t USING (doc) LEFT JOIN shift s USING (doc) LEFT JOIN implied i ON i.doc = o.doc AND i.pos = o.pos
),
ends AS (
  SELECT doc, tag, tok, s, coalesce(e, last + row_number() OVER (PARTITION BY doc, e IS NULL ORDER BY s DESC)) AS e FROM moved
  UNION ALL SELECT v.doc, v.tag, v.tok, p, p FROM (SELECT t.doc, t.tag, t.tok, t.pos + CASE WHEN s.at IS NOT NULL AND t.pos >= s.at THEN s.n ELSE 0 END AS p FROM tags t LEFT JOIN shift s USING (doc) WHERE t.dir = 0) v
),
nodes AS (
  SELECT n.doc, n.tag, n.tok, CAST(n.s AS BIGINT) AS s, CAST(n.e AS BIGINT) AS e, CAST(1 + count(a.s) AS INTEGER) AS level
  FROM ends n LEFT JOIN ends a ON a.doc = n.doc AND a.s < n.s AND n.e < a.e GROUP BY n.doc, n.tag, n.tok, n.s, n.e
)"""

_INSIDE = "a.doc = d.doc AND a.s < d.s AND d.e < a.e"


def _test(axis: str, a: str = "a", d: str = "d") -> str:
    inside = f"{a}.doc = {d}.doc AND {a}.s < {d}.s AND {d}.e < {a}.e"
    return inside if axis == "descendant" else f"{inside} AND {d}.level = {a}.level + 1"


def org_pairs(a: str, d: str, axis: str) -> str:
    hops = " AND hops = 1" if axis == "child" else ""
    return f"WITH RECURSIVE {ORG} SELECT ak AS a_k, k AS d_k, dptag AS d_ptag FROM up WHERE atag = '{a}' AND tag = '{d}'{hops}"


def html_pairs(a: str, d: str, axis: str) -> str:
    return f"WITH {HTML} SELECT a.doc, a.s AS a_s, d.s AS d_s FROM nodes a JOIN nodes d ON {_test(axis)} WHERE a.tag = '{a}' AND d.tag = '{d}'"


def html(body: str) -> str:
    return f"WITH {HTML} {body}"


def org(body: str) -> str:
    return f"WITH RECURSIVE {ORG} {body}"


def _exists(how: str, axis: str) -> str:
    hops = " AND hops = 1" if axis == "child" else ""
    side, kind = how.split("_")
    if side == "left":
        inner = f"SELECT 1 FROM up WHERE up.tag = 'employee' AND up.atag = 'department' AND up.ak = o.k{hops}"
    else:
        inner = f"SELECT 1 FROM up WHERE up.tag = 'department' AND up.k = o.k AND up.atag = 'department'{hops}"
    return org(f"SELECT o.k, o.ptag FROM org o WHERE o.tag = 'department' AND {'NOT ' * (kind == 'anti')}EXISTS ({inner})")


def _worst(shape: str, n: int) -> str:
    """Closed forms for documents of m rows, summed over all documents; the height is the largest."""
    sums = ("m * (m + 1)", "2 * m", "m * (m + 1)", "m * (3 * m + 1) // 2", "m", "m * (m - 1)") if shape == "chain" else ("2 * m", "m", "2 * m", "m * (m + 3) // 2", "2", "m")
    names = ("ad_pairs", "pc_pairs", "sweep_anc", "sweep_desc", "height", "held")
    values = [f"CAST(coalesce({'max' if k == 'height' else 'sum'}({v}), 0) AS BIGINT) AS {k}" for v, k in zip(sums, names, strict=True)]
    return f"WITH docs AS (SELECT p_partkey // {n} AS doc, count(*) AS m FROM part GROUP BY p_partkey // {n}) SELECT {', '.join(values)} FROM docs"


def _counter_sql(lists: str) -> dict[str, str]:
    """The kernels' counters as sums over pairs and open nodes.

    on: ancestors that a stack takes up, those before their document's last descendant; top: an open node without an open
    node above it; ad, pc: pairs, with the top node of the ancestor's chain.
    """
    out = {}
    base = f"""WITH {HTML}, {lists}, lasts AS (SELECT doc, max(s) AS last FROM d GROUP BY doc),
      a2 AS (SELECT a.*, (SELECT min(o.s) FROM a o WHERE o.doc = a.doc AND o.s <= a.s AND a.e <= o.e) AS top, (SELECT count(*) FROM a o WHERE o.doc = a.doc AND o.s <= a.s AND a.e <= o.e) AS depth FROM a),
      met AS (SELECT a2.*, last FROM a2 JOIN lasts USING (doc) WHERE a2.s < last), read_d AS (SELECT d.* FROM d WHERE doc IN (SELECT doc FROM a)),
      ad AS (SELECT a.doc, a.s AS a_s, a.top, d.s AS d_s, a.level AS al, d.level AS dl FROM a2 a JOIN d ON {_INSIDE}), pc AS (SELECT * FROM ad WHERE dl = al + 1)"""
    rows = lambda parts: base + " " + " UNION ALL ".join(f"SELECT '{k}' AS measure, CAST(({v}) AS BIGINT) AS value" for k, v in parts.items())
    pushes, pops, seen = "SELECT count(*) FROM met", "SELECT count(*) FROM met WHERE e < last", "SELECT count(*) FROM read_d"
    range_of = "FROM a JOIN d ON a.doc = d.doc AND a.s <= d.s AND d.s < a.e"
    scanned = f"SELECT count(*) {range_of}"
    # a descendant in n ranges is read again n - 1 times
    again = f"SELECT coalesce(sum(n - 1), 0) FROM (SELECT count(*) AS n {range_of} GROUP BY d.doc, d.s)"
    swept = "SELECT count(*) FROM d JOIN (SELECT doc, s, max(e) OVER (PARTITION BY doc ORDER BY s) AS reach FROM a) o ON o.doc = d.doc AND o.s < d.s AND o.reach >= d.s"
    held = lambda pairs: f"SELECT count(*) FROM {pairs} WHERE a_s <> top"
    peak = lambda pairs, test: f"SELECT coalesce(max(n), 0) FROM (SELECT count(*) AS n FROM {pairs} WHERE {test} GROUP BY doc, top)"
    for short, pairs in (("ad", "ad"), ("pc", "pc")):
        out[f"counters_sweep_anc_{short}"] = rows({"inspected": scanned, "spooled": scanned, "rereads": again})
        out[f"counters_sweep_desc_{short}"] = rows({"inspected": swept, "spooled": swept})
        out[f"counters_stack_desc_{short}"] = rows({"steps": f"SELECT ({pushes}) + ({pops}) + ({seen})" + (" + (SELECT count(*) FROM ad)" if short == "ad" else ""), "height": "SELECT max(depth) FROM met"})
        out[f"counters_stack_anc_{short}"] = rows({"steps": f"SELECT 2 * ({pushes}) + ({seen}) + (SELECT count(*) FROM {pairs})", "held_total": held(pairs), "held_peak": peak(pairs, "a_s <> top")})
    out["counters_stack_anc_lazy"] = rows({"steps": f"SELECT 2 * ({pushes}) + ({seen}) + (SELECT count(*) FROM ad)", "held_total": "SELECT count(*) FROM ad", "held_peak": peak("ad", "true")})
    alone = f"SELECT count(*) {range_of} WHERE EXISTS (SELECT 1 FROM (SELECT doc, s, lead(s) OVER (PARTITION BY doc ORDER BY s) AS next FROM a) x JOIN d y ON y.doc = x.doc AND y.s >= x.next AND y.s < a.e WHERE x.doc = a.doc AND x.s = a.s)"
    out["counters_sweep_anc_lookahead"] = rows({"inspected": scanned, "spooled": alone, "rereads": again})
    first = "SELECT max(n) FROM (SELECT f.doc, (SELECT count(*) FROM a WHERE a.doc = f.doc AND a.s < f.at) + (SELECT count(*) FROM d WHERE d.doc = f.doc AND d.s <= f.at) AS n FROM (SELECT doc, min(d_s) AS at FROM ad GROUP BY doc) f)"
    late = "SELECT max(n) FROM (SELECT f.doc, (SELECT count(*) FROM a WHERE a.doc = f.doc AND a.s < f.e AND a.s < (SELECT last FROM lasts WHERE lasts.doc = f.doc)) + (SELECT count(*) FROM d WHERE d.doc = f.doc AND d.s < f.e) AS n FROM (SELECT a.doc, min(a.e) AS e FROM a JOIN (SELECT DISTINCT doc, top FROM ad) t ON t.doc = a.doc AND t.top = a.s GROUP BY a.doc) f)"
    out["first_output"] = base + " " + " UNION ALL ".join(f"SELECT '{k}' AS algorithm, CAST(({v}) AS BIGINT) AS \"rows\"" for k, v in (("stack_desc", first), ("stack_anc", first), ("stack_anc_lazy", late)))
    return out


def build(org_edges: dict, html_edges: dict, patterns: dict) -> dict[str, str]:
    out = {name: org_pairs(*edge) for name, edge in org_edges.items()}
    for algorithm in ("sweep_anc", "sweep_desc", "stack_desc", "stack_anc", "level_window", "dyadic", "theta"):
        out[f"{algorithm}_ad"] = org_pairs("manager", "employee", "descendant")
        out[f"{algorithm}_pc"] = org_pairs("manager", "employee", "child")
    out["merge_scan_ad"], out["merge_scan_pc"] = org_pairs("manager", "employee", "descendant"), org_pairs("manager", "employee", "child")
    out["sliced_ad"] = org_pairs("department", "employee", "descendant")
    keys = org("SELECT ak AS a_k, k AS d_k FROM up WHERE atag = 'manager' AND tag = 'employee'")
    for name in ("nav_up_descendant", "nav_down_descendant", "theta_merge", "theta_shuffle_hash", "theta_broadcast", "theta_ranged", "theta_covering", "cursor_stack", "theta_nested_loop", "iterated_child_joins", "recursive_sql", "ancestor_table"):
        out[name] = keys
    for name in ("nav_up_child", "nav_down_child"):
        out[name] = keys + " AND hops = 1"
    out["left_pairs"] = org("SELECT a.k AS a_k, d.k AS d_k, d.ptag AS d_ptag FROM (SELECT * FROM org WHERE tag = 'department') a LEFT JOIN (SELECT * FROM org WHERE tag = 'employee') d ON d.ptag = 'department' AND d.pk = a.k")
    out["right_pairs"] = org("SELECT CASE WHEN d.ptag = 'manager' THEN d.pk END AS a_k, d.k AS d_k, d.ptag AS d_ptag FROM org d WHERE d.tag = 'department'")
    for how in ("left_semi", "left_anti", "right_semi", "right_anti"):
        for axis in ("child", "descendant"):
            out[f"{how}_{axis}"] = _exists(how, axis)
    chain = "SELECT e.{up} AS k0, e.k AS k1, m.k AS k2 FROM {e} e JOIN org m ON m.tag = 'email' AND m.ptag = 'employee' AND m.pk = e.k WHERE e.tag = 'employee' AND e.{tag} = 'manager'"
    for suffix in ("", "_a2", "_d2", "_a2_sweep", "_d2_sweep", "_auto"):
        out[f"qc1{suffix}"] = org(chain.format(up="pk", e="org", tag="ptag"))
        out[f"qc2{suffix}"] = org(chain.format(up="ak", e="up", tag="atag"))
    below = "FROM org o LEFT JOIN up ON up.tag = 'employee' AND up.atag = 'department' AND {on} WHERE o.tag = '{tag}' GROUP BY o.k"
    out["count_desc"] = org("SELECT o.k, count(up.k) AS n " + below.format(on="up.ak = o.k", tag="department"))
    out["count_anc"] = org("SELECT o.k, count(up.k) AS n " + below.format(on="up.k = o.k", tag="employee"))
    near = "SELECT {f}(ak, hops) AS a_k, k AS d_k FROM up WHERE tag = 'employee' AND atag = 'department' GROUP BY k"
    out["nearest_ancestor"] = org(near.format(f="arg_min"))
    out["outermost_ancestor"] = org(near.format(f="arg_max"))
    sized = "SELECT o.tag, o.k, (SELECT 1 + count(*) FROM up WHERE up.tag = o.tag AND up.k = o.k) AS level, (SELECT 1 + count(*) FROM up WHERE up.atag = o.tag AND up.ak = o.k{kind}) AS size FROM org o WHERE o.tag {tags}"
    out["encode_org"] = org(sized.format(kind="", tags="<> 'email'"))
    out["edges_forest"] = org(sized.format(kind=" AND up.tag IN ('manager', 'department')", tags="IN ('manager', 'department')"))
    out["org_list_stats"] = org("SELECT tag, count(*) AS n FROM org GROUP BY tag")
    out["selectivity"] = org("SELECT CAST(sum(CASE WHEN tag = 'employee' AND k % 10 = 0 THEN 1 ELSE 0 END) AS BIGINT) AS n, count(*) AS total, round(avg(CASE WHEN tag = 'employee' AND k % 10 = 0 THEN 1.0 ELSE 0.0 END), 6) AS share FROM org")

    out["fk_child_customer_orders"] = "SELECT c_custkey, o_orderkey FROM customer JOIN orders ON o_custkey = c_custkey"
    out["fk_child_returned_lines"] = "SELECT l_orderkey AS o_orderkey, count(*) AS n, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey WHERE l_returnflag = 'R' GROUP BY l_orderkey"
    joined = "FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"
    sums = "count(*) AS n, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS quantity"
    out["fk_desc_region_lineitem"] = f"SELECT r_name, {sums} {joined} GROUP BY r_name"
    out["one_document_ad"] = out["fk_desc_region_lineitem"]
    out["rollup_revenue"] = f"SELECT r_name, n_name, {sums} {joined} GROUP BY ROLLUP (r_name, n_name)"
    out["fk_desc_nation_urgent"] = "SELECT n_name, o_orderkey FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey WHERE o_orderpriority = '1-URGENT'"
    out["encode_fk"] = "SELECT c_custkey, CAST(1 AS BIGINT) AS s, CAST(2 * (1 + count(DISTINCT o_orderkey) + count(l_orderkey)) AS BIGINT) AS e, 1 AS level FROM customer LEFT JOIN orders ON o_custkey = c_custkey LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY c_custkey"

    out["encode_html"] = html("SELECT doc, tag, s, e, level FROM nodes")
    out["encode_prepost"] = html("SELECT doc, tag, row_number() OVER (PARTITION BY doc ORDER BY s) AS pre, row_number() OVER (PARTITION BY doc ORDER BY e, s DESC) AS post, level FROM nodes")
    out |= {name: html_pairs(*edge) for name, edge in html_edges.items()}
    out["stack_desc_html"] = out["stack_anc_html"] = html_pairs("b", "p", "descendant")
    chain = "SELECT a.doc, a.s AS n0, d.s AS n1, x.s AS n2 FROM nodes a JOIN nodes d ON {t} JOIN nodes x ON {u} WHERE a.tag = 'article' AND d.tag = 'p' AND x.tag = 'b'"
    out["hc1"] = html(chain.format(t=_test("child"), u=_test("child", "d", "x")))
    out["hc2"] = html(chain.format(t=_test("descendant"), u=_test("child", "d", "x")))
    pair = "SELECT a.doc, a.s AS n0, d.s AS n1 FROM nodes a JOIN nodes d ON {t} WHERE a.tag = '{a}' AND {d}"
    out["twig_branch"] = html(pair.format(t=_test("descendant"), a="article", d="d.tag = 'b'") + f" AND EXISTS (SELECT 1 FROM nodes h WHERE h.tag = 'h1' AND {_test('child', 'a', 'h')})")
    out["twig_nested"] = html(pair.format(t=_test("descendant"), a="nav", d="d.tag = 'li'") + f" AND EXISTS (SELECT 1 FROM nodes u JOIN nodes x ON {_test('descendant', 'u', 'x')} WHERE u.tag = 'ul' AND x.tag = 'a' AND {_test('child', 'a', 'u')})")
    out["twig_class"] = html(pair.format(t=_test("child"), a="body", d="d.tag = 'div' AND regexp_matches(d.tok, 'class\\s*=\\s*[\"'']?ad[\"'' >]')"))
    out["twig_href"] = html(pair.format(t=_test("child"), a="li", d="d.tag = 'a' AND regexp_matches(d.tok, 'href\\s*=\\s*[\"'']?/The[\"'' >]')"))
    out["wildcard"] = html(chain.replace("a.tag = 'article' AND d.tag = 'p' AND x.tag = 'b'", "a.tag = 'body' AND x.tag = 'p'").format(t=_test("child"), u=_test("child", "d", "x")))
    lists = "a AS (SELECT * FROM nodes WHERE tag = 'b'), d AS (SELECT * FROM nodes WHERE tag = 'p')"
    out["inspect_sweep_anc"] = html("SELECT count(*) AS n FROM nodes a JOIN nodes d ON a.doc = d.doc AND a.s <= d.s AND d.s < a.e WHERE a.tag = 'b' AND d.tag = 'p'")
    out["inspect_sweep_desc"] = f"WITH {HTML}, {lists}, over AS (SELECT doc, s, max(e) OVER (PARTITION BY doc ORDER BY s) AS reach FROM a) SELECT CAST(count(*) AS BIGINT) AS n FROM d JOIN over ON over.doc = d.doc AND over.s < d.s AND over.reach >= d.s"
    out["stack_height"] = f"WITH {HTML}, {lists} SELECT CAST(max(n) AS BIGINT) AS n FROM (SELECT x.doc, x.s, 1 + count(a.s) AS n FROM a x LEFT JOIN a ON a.doc = x.doc AND a.s < x.s AND x.e < a.e GROUP BY x.doc, x.s)"
    out["held_total"] = f"WITH {HTML}, {lists} SELECT count(*) AS n FROM a JOIN d ON {_INSIDE} WHERE EXISTS (SELECT 1 FROM a o WHERE o.doc = a.doc AND o.s < a.s AND a.e < o.e)"
    out["comparisons"] = f"WITH {HTML}, {lists} SELECT (SELECT count(*) FROM a JOIN d ON a.doc = d.doc) AS theta, (SELECT count(*) FROM a) + (SELECT count(*) FROM d) AS one_pass"
    out["html_tag_counts"] = html("SELECT tag, count(*) AS n FROM nodes GROUP BY tag")
    out["html_list_stats"] = f"WITH {HTML}, {lists}, per AS (SELECT doc, count(*) AS n, count(DISTINCT level) AS l FROM d GROUP BY doc) SELECT CAST(sum(n) AS BIGINT) AS rows, count(*) AS docs, max(n) AS largest, max(l) AS levels, EXISTS (SELECT 1 FROM d x JOIN d y ON x.doc = y.doc AND x.s < y.s AND y.e < x.e) AS nested FROM per"
    out["cube_tags"] = html(f"SELECT a.tag AS tag_a, d.tag AS tag_d, count(*) AS n FROM nodes a JOIN nodes d ON {_test('child')} GROUP BY CUBE (a.tag, d.tag)")
    out["grouping_sets_tags"] = html(f"SELECT a.tag AS tag_a, d.tag AS tag_d, count(*) AS n FROM nodes a JOIN nodes d ON {_test('child')} GROUP BY GROUPING SETS ((a.tag), (d.tag), ())")
    sizes = "(SELECT a.doc, a.s, a.tag, 1 + count(d.s) AS n FROM nodes a LEFT JOIN nodes d ON a.doc = d.doc AND a.s < d.s AND d.e < a.e GROUP BY a.doc, a.s, a.tag)"
    out["subtree_percentiles"] = html(f"SELECT tag, count(*) AS nodes, quantile_disc(n, 0.5) AS median, quantile_disc(n, 0.9) AS p90 FROM {sizes} GROUP BY tag")
    out["subtree_quartiles"] = html(f"SELECT doc, s, ntile(4) OVER (PARTITION BY doc ORDER BY n, s) AS quarter FROM {sizes}")
    out["topk_subtrees"] = html("SELECT a.doc, a.s, 1 + count(d.s) AS n FROM nodes a LEFT JOIN nodes d ON a.doc = d.doc AND a.s < d.s AND d.e < a.e WHERE a.level > 1 GROUP BY a.doc, a.s ORDER BY n DESC, a.doc, a.s LIMIT 10")
    out["node_paths"] = html("SELECT d.doc, d.s, coalesce(string_agg(a.tag, '/' ORDER BY a.s) || '/', '') || any_value(d.tag) AS path FROM nodes d LEFT JOIN nodes a ON a.doc = d.doc AND a.s < d.s AND d.e < a.e GROUP BY d.doc, d.s")
    parents = f"kids AS (SELECT d.doc, d.s, a.s AS up FROM nodes d LEFT JOIN nodes a ON {_test('child')})"
    out["sibling_ranks"] = f"WITH {HTML}, {parents} SELECT k.doc, k.s, row_number() OVER (PARTITION BY k.doc, k.up ORDER BY k.s) AS rank, (SELECT count(*) FROM kids x WHERE x.doc = k.doc AND x.up = k.s) AS fanout FROM kids k"
    out["near_pairs"] = html("SELECT a.doc, a.s AS a_s, d.s AS d_s FROM nodes a JOIN nodes d ON a.doc = d.doc AND d.s > a.e AND d.s - a.e <= 8 WHERE a.tag = 'li' AND d.tag = 'li'")
    out["common_ancestors"] = html("SELECT x.doc, x.s AS x_s, y.s AS y_s, max(a.s) AS a_s FROM nodes x JOIN nodes y ON x.doc = y.doc JOIN nodes a ON a.doc = x.doc AND a.s < x.s AND x.e < a.e AND a.s < y.s AND y.e < a.e WHERE x.tag = 'h1' AND y.tag = 'b' GROUP BY x.doc, x.s, y.s")
    under = "EXISTS (SELECT 1 FROM nodes b WHERE b.tag = 'b' AND b.doc = p.doc AND b.s < p.s AND p.e < b.e)"
    over = "EXISTS (SELECT 1 FROM nodes b WHERE b.tag = 'b' AND b.doc = p.doc AND p.s < b.s AND b.e < p.e AND b.level = p.level + 1)"
    out["set_ops"] = html(f"SELECT p.doc, p.s FROM nodes p WHERE p.tag = 'p' AND {under} <> {over}")

    out["encode_text"] = """WITH lines AS (SELECT doc_id AS doc, unnest(string_split(text, chr(10))) AS line_text, unnest(range(1, len(string_split(text, chr(10))) + 1)) AS line FROM documents),
      sized AS (SELECT doc, line, len(list_filter(string_split(line_text, ' '), lambda w: w <> '')) AS n FROM lines),
      placed AS (SELECT doc, line, n, coalesce(sum(n) OVER (PARTITION BY doc ORDER BY line ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS w FROM sized)
      SELECT doc, CAST(line AS BIGINT) AS line, CAST(2 * line + w AS BIGINT) AS s, CAST(2 * line + w + n + 1 AS BIGINT) AS e FROM placed"""
    out["line_word"] = """SELECT doc_id AS doc, CAST(line AS BIGINT) AS line, count(*) AS n FROM (SELECT doc_id, line, unnest(string_split(line_text, ' ')) AS w FROM
      (SELECT doc_id, unnest(string_split(text, chr(10))) AS line_text, unnest(range(1, len(string_split(text, chr(10))) + 1)) AS line FROM documents WHERE lang = 'en')) WHERE w = 'the' GROUP BY doc_id, line"""
    out["turn_word"] = "SELECT conv_id AS doc, turn, count(*) AS n FROM (SELECT conv_id, turn, unnest(regexp_split_to_array(text, '[ \\n]')) AS w FROM conversations) WHERE w = 'the' GROUP BY conv_id, turn"
    out["good_quality_words"] = "SELECT doc_id AS doc, CAST(len(list_filter(regexp_split_to_array(text, '[ \\n]'), lambda w: w = 'and')) AS BIGINT) AS n FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1)"
    out["day_event"] = "SELECT user_id AS doc, strftime(ts, '%Y-%m-%d') AS day, event_id FROM events"
    out["stream_day_event"] = """WITH marked AS (SELECT user_id, event_id, ts, date_trunc('day', ts) IS DISTINCT FROM lag(date_trunc('day', ts)) OVER w AS day, date_trunc('hour', ts) IS DISTINCT FROM lag(date_trunc('hour', ts)) OVER w AS hour, row_number() OVER w AS i
        FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
      opened AS (SELECT user_id, i, sum(CAST(day AS INT)) OVER w AS days, sum(CAST(day OR hour AS INT)) OVER w AS hours FROM marked WINDOW w AS (PARTITION BY user_id ORDER BY i)),
      placed AS (SELECT user_id, days, 2 * (days + hours) + 2 * i - 2 AS s FROM opened)
      SELECT user_id AS doc, CAST(min(s) OVER (PARTITION BY user_id, days) - 2 AS BIGINT) AS a_s, CAST(s AS BIGINT) AS d_s FROM placed"""
    seen = {("child", "up"): "org WHERE tag = 'email'", ("child", "down"): "org WHERE ptag = 'employee'", ("descendant", "up"): "up WHERE tag = 'email'", ("descendant", "down"): "up WHERE atag = 'employee'"}
    out["nodes_visited"] = org(" UNION ALL ".join(f"SELECT '{axis}' AS axis, '{way}' AS way, (SELECT count(*) FROM {rows}) AS visited" for (axis, way), rows in seen.items()))
    out["hour_event"] = "SELECT user_id AS doc, strftime(ts, '%Y-%m-%d %H') AS hour, count(*) AS n FROM events GROUP BY ALL"
    out["session_session"] = """WITH gaps AS (SELECT user_id, event_id, ts, epoch_us(ts) - lag(epoch_us(ts)) OVER w AS gap FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
      numbered AS (SELECT user_id, sum(CASE WHEN gap IS NULL OR gap > 21600000000 THEN 1 ELSE 0 END) OVER w AS o, sum(CASE WHEN gap IS NULL OR gap > 3600000000 THEN 1 ELSE 0 END) OVER w AS i FROM gaps WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id))
      SELECT DISTINCT user_id AS doc, CAST(o AS BIGINT) AS outer_no, CAST(i AS BIGINT) AS inner_no FROM numbered"""
    out["postings"] = """WITH lines AS (SELECT doc_id, unnest(string_split(text, chr(10))) AS t, unnest(range(1, len(string_split(text, chr(10))) + 1)) AS line FROM documents),
      words AS (SELECT doc_id, line, unnest(list_filter(string_split(t, ' '), lambda w: w <> '')) AS word, unnest(range(1, len(list_filter(string_split(t, ' '), lambda w: w <> '')) + 1)) AS i FROM lines),
      numbered AS (SELECT *, 2 * line + row_number() OVER (PARTITION BY doc_id ORDER BY line, i) AS s FROM words)
      SELECT word, doc_id AS doc, count(*) AS n, CAST(min(s) AS BIGINT) AS first FROM numbered GROUP BY word, doc_id"""
    part = "SELECT CAST({f} AS BIGINT) AS fanout, CAST({r} AS DOUBLE) AS root_share, (WITH RECURSIVE {org} SELECT count(*) FROM up WHERE atag = 'manager' AND tag = 'department') AS n"
    out["gen_sweep"] = " UNION ALL ".join(part.format(f=f, r=r, org=shaped(f, r)) for f, r in SHAPES)
    href = "regexp_extract(d.tok, 'href\\s*=\\s*[\"'']?([^\"'' >]*)', 1)"
    inside = f"inside AS (SELECT {href} AS href, doc, count(*) AS n FROM nodes d WHERE d.tag = 'a' AND EXISTS (SELECT 1 FROM nodes a WHERE a.tag = 'li' AND {_INSIDE}) GROUP BY 1, 2)"
    out["value_join"] = f"WITH {HTML}, {inside} SELECT a.href, a.doc AS doc_a, b.doc AS doc_b, a.n * b.n AS n FROM inside a JOIN inside b ON a.href = b.href AND a.doc < b.doc"
    out["inverted_only"] = f"WITH {HTML}, {lists} SELECT (SELECT count(*) FROM a JOIN d ON a.doc = d.doc AND a.s < d.s) AS by_starts, (SELECT count(*) FROM a JOIN d ON {_INSIDE}) AS by_regions"
    out |= _counter_sql(lists)
    for n in (10, 100, 1000):
        out[f"worst_chain_{n}"], out[f"worst_star_{n}"] = _worst("chain", n), _worst("star", n)
    return out
