"""SQL of the graph databases and of brute-force superposition, for DuckDB."""

from __future__ import annotations

#: e(gid, src, dst, eweight, elabel, flag) of the basket database.
_LINES = """lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey"""


def basket(gid: str = "o_custkey", label: str = "bucket", name: str = "e") -> str:
    value = "CASE WHEN eweight <= 40 THEN 'a' WHEN eweight <= 47 THEN 'b' ELSE 'c' END" if label == "bucket" else "flag"
    return f"""{name} AS MATERIALIZED (SELECT gid, src, dst, eweight, {value} AS elabel FROM (
        SELECT {gid} AS gid, CAST(substring(p_brand, 7) AS BIGINT) AS src, CAST(100 + s_nationkey AS BIGINT) AS dst,
               min(l_quantity) AS eweight, min(l_returnflag) AS flag
        FROM {_LINES} GROUP BY ALL))"""


BASKET = basket()

BASKET_V = f"""v AS MATERIALIZED (SELECT gid, vid, CASE WHEN vid < 100 THEN 'B' || (vid % 5) ELSE r_name END AS vlabel, CAST(n AS DOUBLE) AS vweight
    FROM (SELECT gid, vid, count(*) AS n FROM (
            SELECT o_custkey AS gid, CAST(substring(p_brand, 7) AS BIGINT) AS vid FROM {_LINES}
            UNION ALL SELECT o_custkey, CAST(100 + s_nationkey AS BIGINT) FROM {_LINES}) GROUP BY gid, vid)
    LEFT JOIN nation ON vid = 100 + n_nationkey LEFT JOIN region ON n_regionkey = r_regionkey)"""


def words(table: str, key: str) -> str:
    """e and v of word graphs."""
    return f"""w AS (SELECT {key} AS gid, regexp_extract_all(lower(text), '[a-z]+') AS l FROM {table}),
    p AS (SELECT gid, least(a, b) AS a, greatest(a, b) AS b FROM (
        SELECT gid, l[i] AS a, l[i + 1] AS b FROM (SELECT gid, l, unnest(range(1, len(l))) AS i FROM w)) WHERE a <> b),
    c AS (SELECT gid, a, b, CAST(count(*) AS DOUBLE) AS eweight FROM p GROUP BY ALL),
    n AS (SELECT gid, word, dense_rank() OVER (PARTITION BY gid ORDER BY word) AS vid FROM (SELECT gid, a AS word FROM c UNION SELECT gid, b FROM c)),
    e AS MATERIALIZED (SELECT c.gid, x.vid AS src, y.vid AS dst, eweight,
        CASE WHEN greatest(length(a), length(b)) <= 4 THEN 'S' WHEN greatest(length(a), length(b)) <= 8 THEN 'M' ELSE 'L' END AS elabel
        FROM c JOIN n x ON c.gid = x.gid AND a = x.word JOIN n y ON c.gid = y.gid AND b = y.word)"""


TRAIL = """t AS (SELECT user_id AS gid, event_type, value, CAST(hour(ts) AS BIGINT) AS h, CAST(lead(hour(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS BIGINT) AS n FROM events),
    e AS MATERIALIZED (SELECT gid, least(h, n) AS src, greatest(h, n) AS dst, min(event_type) AS elabel, min(value) AS eweight FROM t WHERE n IS NOT NULL AND n <> h GROUP BY ALL)"""

DIALOG = """t AS (SELECT conv_id AS gid, turn AS src, lead(turn) OVER w AS dst, concat_ws('-', role, lead(role) OVER w) AS elabel,
        CAST(abs(length(text) - lead(length(text)) OVER w) AS DOUBLE) AS eweight FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn)),
    e AS MATERIALIZED (SELECT * FROM t WHERE dst IS NOT NULL AND dst <> src)"""

PATCH = """r AS (SELECT vec_id // 10 AS gid, vec_id, CAST(embedding AS DOUBLE[]) AS x FROM embeddings),
    q AS (SELECT a.gid, a.vec_id AS a, b.vec_id AS b, round(1 - list_sum(list_transform(list_zip(a.x, b.x), lambda z: z[1] * z[2])) / sqrt(list_sum(list_transform(a.x, lambda z: z * z)) * list_sum(list_transform(b.x, lambda z: z * z))), 4) AS d
        FROM r a JOIN r b ON a.gid = b.gid AND a.vec_id <> b.vec_id),
    k AS (SELECT * FROM q QUALIFY row_number() OVER (PARTITION BY gid, a ORDER BY d, b) <= 2),
    e AS MATERIALIZED (SELECT gid, least(a, b) AS src, greatest(a, b) AS dst, min(d) AS eweight, CASE WHEN min(d) < 0.5 THEN 'near' ELSE 'far' END AS elabel FROM k GROUP BY gid, least(a, b), greatest(a, b))"""

SYM = "s AS MATERIALIZED (SELECT gid, src AS u, dst AS v, elabel, eweight FROM e UNION ALL SELECT gid, dst, src, elabel, eweight FROM e)"


def placements(edges: list[tuple[int, int]], extra: str = "", condition: str = "true", start: str = "true") -> str:
    """All embeddings of a shape as SELECT gid, v<i>, l<k>, w<k> over s; edges in an order that stays connected."""
    at, where, names = {}, [], []
    for k, (a, b) in enumerate(edges):
        t = f"t{k}"
        names.append(t)
        if k:
            where.append(f"{t}.gid = t0.gid")
        for x, col in ((a, f"{t}.u"), (b, f"{t}.v")):
            if x in at:
                where.append(f"{col} = {at[x]}")
            else:
                where += [f"{col} <> {c}" for c in at.values() if not (c == f"{t}.u")]
                at[x] = col
    cols = ["t0.gid"] + [f"{c} AS v{x}" for x, c in sorted(at.items())] + [f"t{k}.elabel AS l{k}, t{k}.eweight AS w{k}" for k in range(len(edges))]
    return f"SELECT {', '.join(cols)}{extra} FROM {', '.join(f's {t}' for t in names)} WHERE {' AND '.join(where + [start.replace('gid', 't0.gid'), condition])}"


def costs(labels: list[str]) -> str:
    return " + ".join(f"CASE WHEN l{k} = '{x}' THEN 0 ELSE 1 END" for k, x in enumerate(labels))


def least_distance(edges: list[tuple[int, int]], labels: list[str], start: str = "true") -> str:
    """gid, distance by all superpositions, edge labels only."""
    return f"SELECT gid, CAST(min({costs(labels)}) AS DOUBLE) AS distance FROM ({placements(edges, start=start)}) GROUP BY gid"


def least_vector(perms: list[tuple[int, ...]], prefix: str = "l") -> str:
    """The least rearrangement as a comma-joined string of labels (single letters order alike joined or not)."""
    forms = [f"concat_ws(',', {', '.join(f'{prefix}{i}' for i in p)})" for p in perms]
    return f"least({', '.join(forms)})" if len(forms) > 1 else forms[0]


def filter_tables(images: str, fragments: dict[int, list], probe_of: dict, forms: list[tuple], configs: list[tuple], choice: str = "w > 0", last: str = "len(rest) = 0") -> str:
    """The whole filter as SQL tables, for queries known beforehand: hit, need, part, kept, held and what leads to them.

    images: the CTEs of img(class_key, gid, vec); fragments: by query, with their numbers; forms: (probe, class_key,
    rearranged vector); configs: (setting, sigma, lam, eps or None). Weights, the greedy choice (heaviest, most edges,
    least number), intersection and bound are all spelled out over least distances from the images themselves.
    choice: which fragments the partition may take; last: the state of the choice that counts."""
    values = lambda rows: "VALUES " + ", ".join("(" + ", ".join(map(str, r)) + ")" for r in rows)
    near = {(q, f.fid): [g.fid for g in fs if g.fid != f.fid and set(g.vset) & set(f.vset)] for q, fs in fragments.items() for f in fs}
    return f"""{images}, cfg(cid, setting, sigma, lam, eps) AS ({values([(k, f"'{s}'", x, lam, "NULL" if eps is None else eps) for k, (s, x, lam, eps) in enumerate(configs)])}),
    form(probe, class_key, q) AS ({values([(p, f"'{k}'", list(v)) for p, k, v in forms])}),
    fr(qid, fid, probe, n_e, near) AS ({values([(q, f.fid, probe_of[f.class_key, f.vec], len(f.eset), f"{near[q, f.fid]}::INT[]") for q, fs in fragments.items() for f in fs])}),
    cls(qid, class_key) AS ({values(sorted({(q, f"'{f.class_key}'") for q, fs in fragments.items() for f in fs}))}),
    post AS MATERIALIZED (SELECT DISTINCT class_key, vec, gid FROM img),
    h AS (SELECT probe, class_key, vec, min(list_sum(list_transform(list_zip(x, q), lambda z: CASE WHEN z[1] = z[2] THEN 0 ELSE 1 END))) AS d
        FROM (SELECT DISTINCT class_key, vec, string_split(vec, ',') AS x FROM img) JOIN form USING (class_key) GROUP BY ALL),
    dist AS MATERIALIZED (SELECT cid, probe, gid, CAST(min(d) AS DOUBLE) AS d FROM post JOIN h USING (class_key, vec) JOIN cfg ON d <= sigma GROUP BY cid, probe, gid),
    n AS (SELECT CAST(count(DISTINCT gid) AS DOUBLE) AS n FROM e),
    wt AS MATERIALIZED (SELECT cid, probe, (coalesce(sum(d), 0) + (any_value(n) - count(d)) * (any_value(lam) * any_value(sigma))) / any_value(n) AS w
        FROM (SELECT DISTINCT probe FROM form) CROSS JOIN cfg CROSS JOIN n LEFT JOIN dist USING (cid, probe) GROUP BY cid, probe),
    f AS MATERIALIZED (SELECT cid, qid, fid, probe, n_e, near, w FROM fr JOIN wt USING (probe) JOIN cfg USING (cid) WHERE eps IS NULL OR w > eps),
    g(cid, qid, step, taken, rest) AS (SELECT cid, qid, 0, []::INT[], list(fid) FROM f WHERE {choice} GROUP BY cid, qid
        UNION ALL SELECT cid, qid, step + 1, list_append(taken, p), list_filter(rest, lambda x: x <> p AND NOT list_contains(near, x))
        FROM (SELECT b.*, fr.near FROM (SELECT g.cid, g.qid, step, taken, rest, (SELECT arg_max(f.fid, (f.w, f.n_e, -f.fid)) FROM f WHERE f.cid = g.cid AND f.qid = g.qid AND list_contains(g.rest, f.fid)) AS p FROM g WHERE len(rest) > 0) b JOIN fr ON fr.qid = b.qid AND fr.fid = b.p)),
    part AS (SELECT cid, qid, probe, count(*) AS times FROM (SELECT cid, qid, unnest(taken) AS fid FROM g WHERE {last}) JOIN f USING (cid, qid, fid) GROUP BY ALL),
    wanted AS (SELECT DISTINCT cid, qid, probe FROM f),
    need AS (SELECT cid, qid, count(*) AS need FROM wanted GROUP BY ALL),
    hit AS (SELECT cid, qid, gid, count(*) AS have, sum(d * coalesce(times, 0)) AS bound FROM dist JOIN wanted USING (cid, probe) LEFT JOIN part USING (cid, qid, probe) GROUP BY ALL),
    kept AS (SELECT cid, qid, count(*) AS y_filter FROM hit JOIN need USING (cid, qid) JOIN cfg USING (cid) WHERE have = need AND bound <= sigma GROUP BY ALL),
    held AS (SELECT qid, count(*) AS y_struct FROM (SELECT qid, gid FROM (SELECT DISTINCT class_key, gid FROM img) JOIN cls USING (class_key) GROUP BY qid, gid
        HAVING count(*) = (SELECT count(*) FROM cls c WHERE c.qid = cls.qid)) GROUP BY qid)"""


def filter_counts(workload: str) -> str:
    """workload, sigma, setting, qid, y_struct, y_filter of the filter's tables."""
    return f"""
    SELECT '{workload}' AS workload, CAST(sigma AS DOUBLE) AS sigma, setting, CAST(q.qid AS BIGINT) AS qid, CAST(coalesce(y_struct, 0) AS BIGINT) AS y_struct, CAST(coalesce(y_filter, 0) AS BIGINT) AS y_filter
    FROM (SELECT DISTINCT qid FROM fr) q CROSS JOIN cfg LEFT JOIN held USING (qid) LEFT JOIN kept USING (cid, qid)"""
