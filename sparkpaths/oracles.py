"""DuckDB SQL for the queries of this package: graphs as plain SQL, distances as a keyed recursion, phases as a state machine."""

from __future__ import annotations

SYM = "SELECT src, dst, w FROM {e} UNION ALL SELECT dst, src, w FROM {e}"
EDGES = {
    "tg1": "SELECT 2*l_partkey AS src, 2*l_suppkey+1 AS dst, CAST(1+(31*l_partkey+17*l_suppkey)%100 AS BIGINT) AS w FROM (SELECT DISTINCT l_partkey, l_suppkey FROM lineitem)",
    "tg2": "SELECT 2*o_custkey AS src, 2*l_partkey+1 AS dst, CAST(min(l_quantity) AS BIGINT) AS w FROM lineitem JOIN orders ON l_orderkey=o_orderkey GROUP BY 1,2",
    "tg3": "SELECT 2*l_orderkey AS src, 2*l_partkey+1 AS dst, CAST(min(l_quantity) AS BIGINT) AS w FROM lineitem GROUP BY 1,2",
    "tg4": "SELECT 2*o_custkey AS src, 2*l_suppkey+1 AS dst, CAST(min(ceil(l_extendedprice/1000)) AS BIGINT) AS w FROM lineitem JOIN orders ON l_orderkey=o_orderkey GROUP BY 1,2",
    "tg6": "SELECT 2*user_id AS src, 2*k+1 AS dst, CAST(round(min(value)*100) AS BIGINT) AS w FROM (SELECT user_id, CAST(json_extract_string(props,'$.k') AS BIGINT) AS k, value FROM events) GROUP BY 1,2",
    "tg8": "SELECT 2*page_id AS src, 2*r+1 AS dst, CAST(1+length(href)%7 AS BIGINT) AS w FROM (SELECT page_id, href, dense_rank() OVER (ORDER BY href)-1 AS r FROM (SELECT DISTINCT page_id, unnest(regexp_extract_all(html,'href=\"([^\"]*)\"',1)) AS href FROM pages))",
}


def arcs(graph: str) -> str:
    return f"edges_ AS ({EDGES[graph]}), arcs_ AS ({SYM.format(e='edges_')})"


DIST = "dist_(id, dist) USING KEY (id) AS (SELECT CAST({s} AS BIGINT), CAST(0 AS BIGINT) UNION SELECT a.dst, min(d.dist+a.w) FROM dist_ d JOIN arcs_ a ON a.src=d.id LEFT JOIN recurring.dist_ r ON r.id=a.dst WHERE r.dist IS NULL OR d.dist+a.w<r.dist GROUP BY a.dst)"


def distances(graph: str, source: int = 0) -> str:
    return f"WITH RECURSIVE {arcs(graph)}, {DIST.format(s=source)} SELECT CAST({source} AS BIGINT) AS sid, n.id, d.dist FROM (SELECT DISTINCT src AS id FROM arcs_) n LEFT JOIN dist_ d ON d.id=n.id"


def parents(graph: str, source: int = 0) -> str:
    return f"WITH RECURSIVE {arcs(graph)}, {DIST.format(s=source)}, t AS (SELECT a.dst AS id, min(a.src) AS parent FROM arcs_ a JOIN dist_ x ON x.id=a.src JOIN dist_ y ON y.id=a.dst WHERE y.dist=x.dist+a.w GROUP BY 1) SELECT CAST({source} AS BIGINT) AS sid, d.id, d.dist, t.parent FROM dist_ d LEFT JOIN t USING (id)"


STATS = "SELECT count(*) AS n, CAST(sum(d)//2 AS BIGINT) AS m, sum(d)/2.0/count(*) AS c, max(d) AS max_degree, avg(d) AS mean_degree, max(d)/avg(d) AS skew FROM (SELECT src, count(*) AS d FROM arcs_ GROUP BY 1)"


def hashed(*keys: str) -> str:
    joined = "||'|'||".join(f"CAST({k} AS VARCHAR)" for k in keys)
    return f"CAST(('0x'||substr(md5({joined}),1,8)) AS BIGINT)"


GNM = f"SELECT {hashed('1', 'o_orderkey', '0')} % 1000 AS src, {hashed('1', 'o_orderkey', '1')} % 1000 AS dst, o_orderkey AS slot FROM orders"
GRID = f"WITH cell AS (SELECT row_number() OVER (ORDER BY p_partkey)-1 AS c, (SELECT count(*)//50 FROM part) AS rows_ FROM part) SELECT src, dst, slot FROM (SELECT c AS src, c+1 AS dst, 2*c AS slot FROM cell WHERE c<rows_*50 AND c%50<>49 UNION ALL SELECT c, c+50, 2*c+1 FROM cell WHERE c<(rows_-1)*50) WHERE {hashed('1', 'slot')}/4294967296.0 >= 0.1"


def rmat(levels: int = 8) -> str:
    src, dst = "0", "0"
    cols = ", ".join(f"{hashed('1', 'o_orderkey', str(k))}/4294967296.0 AS u{k}" for k in range(levels))
    for k in range(levels):
        src = f"({src}*2 + CASE WHEN u{k}>=0.45+0.22 THEN 1 ELSE 0 END)"
        dst = f"({dst}*2 + CASE WHEN (u{k}>=0.45 AND u{k}<0.45+0.22) OR u{k}>=0.45+0.22+0.22 THEN 1 ELSE 0 END)"
    return f"SELECT CAST({src} AS BIGINT) AS src, CAST({dst} AS BIGINT) AS dst, o_orderkey AS slot FROM (SELECT o_orderkey, {cols} FROM orders)"


WEIGHTS = f"WITH u AS (SELECT o_orderkey AS slot, ({hashed('7', 'o_orderkey')}+1)/4294967297.0 AS u FROM orders) SELECT slot, round(u,6) AS uniform, round(power(power(0.005,1-1.287)+u*(1-power(0.005,1-1.287)),1/(1-1.287)),6) AS power FROM u"

_WHOLE = "[CAST(round(CAST(x AS DOUBLE)*1000) AS BIGINT) for x in embedding]"
MORE_ARCS = {
    "tg5": "SELECT user_id AS src, nxt AS dst, min(greatest(1, epoch_us(t2)//1000-epoch_us(ts)//1000)) AS w FROM (SELECT ts, user_id, lead(ts) OVER o AS t2, lead(user_id) OVER o AS nxt FROM events WINDOW o AS (ORDER BY ts, event_id)) WHERE nxt <> user_id GROUP BY 1,2",
    "tg7": f"WITH s AS (SELECT CAST(vec_id AS BIGINT) AS id, label, {_WHOLE} AS v FROM embeddings), m AS (SELECT *, CAST(list_sum([x*x for x in v]) AS BIGINT) AS nn FROM s) SELECT src, dst, w FROM (SELECT a.id AS src, b.id AS dst, greatest(1, CAST(round((1-CAST(list_sum([p[1]*p[2] for p in list_zip(a.v,b.v)]) AS BIGINT)/sqrt(CAST(a.nn AS DOUBLE)*CAST(b.nn AS DOUBLE)))*1e6) AS BIGINT)) AS w FROM m a JOIN m b ON a.label=b.label AND a.id<>b.id) QUALIFY row_number() OVER (PARTITION BY src ORDER BY w, dst) <= 8",
    "tg9": "WITH e AS (SELECT 0::BIGINT AS src, CAST(1+r_regionkey AS BIGINT) AS dst, 1::BIGINT AS w FROM region UNION ALL SELECT 1+n_regionkey, 10+n_nationkey, 1 FROM nation UNION ALL SELECT 10+c_nationkey, 1000+2*c_custkey, CAST(1+floor(abs(c_acctbal)/1000) AS BIGINT) FROM customer UNION ALL SELECT 10+s_nationkey, 1001+2*s_suppkey, CAST(1+floor(abs(s_acctbal)/1000) AS BIGINT) FROM supplier) "
    + SYM.format(e="e"),
    "tg10": "WITH l AS (SELECT DISTINCT doc_id, line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(line) >= 40), f AS (SELECT line, min(doc_id) AS src FROM l GROUP BY 1), e AS (SELECT f.src, l.doc_id AS dst, CAST(min(1+length(line)%7) AS BIGINT) AS w FROM l JOIN f USING (line) WHERE l.doc_id <> f.src GROUP BY 1,2) "
    + SYM.format(e="e"),
    "tg11": "WITH t AS (SELECT conv_id, CAST(2*(conv_id*1000+turn) AS BIGINT) AS src, turn, CAST(1+length(coalesce(text,''))%13 AS BIGINT) AS w, CAST(2*(length(coalesce(text,''))//50)+1 AS BIGINT) AS band FROM conversations), e AS (SELECT * FROM (SELECT src, lead(src) OVER (PARTITION BY conv_id ORDER BY turn) AS dst, w FROM t) WHERE dst IS NOT NULL UNION ALL SELECT src, band, w FROM t) "
    + SYM.format(e="e"),
}
