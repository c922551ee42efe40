"""DuckDB SQL of the phase machine: one row for each node and phase, so that counters can be compared with those of the engine."""

from __future__ import annotations

from .oracles import hashed

#: Slots of an edge list and cells of a grid follow the tables.
SLOTS, CELLS = "(SELECT count(*) FROM lineitem)", "(SELECT count(*) FROM part)"


def uniform(seed: int = 7) -> str:
    return f"(({hashed(str(seed), 'slot')}+1)/4294967297.0)"


def weight(law: str, top: int) -> str:
    """Integer weight of a slot, 1 to top."""
    u = uniform()
    power = f"power(power(0.005,1-1.287)+{u}*(1-power(0.005,1-1.287)),1/(1-1.287))"
    value = {"uniform": u, "power": power, "mirror": f"greatest(1-{power},1e-9)"}[law]
    return f"CAST(ceil({value}*{top}) AS BIGINT)"


def edges(kind: str, c: int = 0, law: str = "uniform", top: int = 1000) -> str:
    """Simple weighted edges (src, dst, w) of a generated graph."""
    if kind == "random":
        raw = f"SELECT {hashed('1', 'range', '0')} % greatest(2, {SLOTS}//{c}) AS src, {hashed('1', 'range', '1')} % greatest(2, {SLOTS}//{c}) AS dst, range AS slot FROM range({SLOTS})"
    elif kind == "skewed":
        levels = f"greatest(1, CAST(round(log2(greatest(2, {SLOTS}//{c}))) AS INT))"
        draws = ", ".join(f"{hashed('1', 'range', str(k))}/4294967296.0 AS u{k}" for k in range(20))
        bit = lambda test: "+".join(f"CASE WHEN {k}<l AND ({test.format(u=f'u{k}')}) THEN 1::BIGINT<<(l-1-{k}) ELSE 0 END" for k in range(20))
        src, dst = bit("{u}>=0.45+0.22"), bit("({u}>=0.45 AND {u}<0.45+0.22) OR {u}>=0.45+0.22+0.22")
        raw = f"SELECT {src} AS src, {dst} AS dst, range AS slot FROM (SELECT range, {levels} AS l, {draws} FROM range({SLOTS}))"
    else:
        raw = (
            f"SELECT src, dst, slot FROM (SELECT r*cols+x AS src, r*cols+x+1 AS dst, 2*(r*cols+x) AS slot FROM cell WHERE x<cols-1 UNION ALL SELECT r*cols+x, (r+1)*cols+x, 2*(r*cols+x)+1 FROM cell WHERE r<rows_-1) WHERE {hashed('1', 'slot')}/4294967296.0 >= 0.1"
        )
        side = f"greatest(1, CAST(floor(sqrt({CELLS}//{125 if kind == 'grid_long' else 1})) AS BIGINT))"
        raw = f"WITH shape AS (SELECT {side} AS rows_, greatest(1, {CELLS}//{side}) AS cols), cell AS (SELECT range//cols AS r, range%cols AS x, rows_, cols FROM shape, range((SELECT rows_*cols FROM shape))) {raw}"
    return f"SELECT least(src,dst) AS src, greatest(src,dst) AS dst, min({weight(law, top)}) AS w FROM ({raw}) WHERE src<>dst GROUP BY 1,2"


def machine(graph_edges: str, delta: float, source: str = "busiest") -> str:
    """A SELECT of one row for each phase: epoch, phase, heavy, bucket, active, requests, targets, relaxed, moves, best_relaxed, best_moves, again."""
    start = "(SELECT src FROM arcs_ GROUP BY src ORDER BY count(*) DESC, src LIMIT 1)" if source == "busiest" else source
    return f"""WITH RECURSIVE edges_ AS MATERIALIZED ({graph_edges}), arcs_ AS MATERIALIZED (SELECT src, dst, w FROM edges_ UNION ALL SELECT dst, src, w FROM edges_),
p(it, ek, heavy, k, id, dist, b, hp, act, again, n, rel, mov, brel, bmov) AS (
SELECT 0, CAST(NULL AS BIGINT), false, CAST(0 AS BIGINT), id, CASE WHEN id={start} THEN CAST(0 AS BIGINT) END, CASE WHEN id={start} THEN CAST(0 AS BIGINT) END, false, 0, 0, 0, 0, 0, 0, 0 FROM (SELECT DISTINCT src AS id FROM arcs_)
UNION ALL
SELECT it+1, k, CASE WHEN heavy THEN false ELSE coalesce(nk<>k, true) END, CASE WHEN heavy THEN nk ELSE k END, id, dist, b, hp, act, again, n, rel, mov, brel, bmov FROM (
WITH cur AS MATERIALIZED (SELECT *, CASE WHEN heavy THEN hp ELSE coalesce(b=k,false) END AS a FROM p WHERE k IS NOT NULL),
rest AS MATERIALIZED (SELECT it, heavy, k, id, dist, CASE WHEN NOT heavy AND a THEN NULL ELSE b END AS b, CASE WHEN heavy THEN false ELSE hp OR a END AS hp, a, CASE WHEN NOT heavy AND a AND hp THEN 1 ELSE 0 END AS again FROM cur),
req AS (SELECT x.src, x.dst, c.dist+x.w AS cand FROM cur c JOIN arcs_ x ON x.src=c.id WHERE c.a AND (x.w>{delta})=c.heavy),
seen AS (SELECT q.dst, q.cand, r.dist AS old, r.b AS held, min(q.cand) OVER (PARTITION BY q.dst ORDER BY q.src, q.cand ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS low FROM req q JOIN rest r ON r.id=q.dst),
tried AS (SELECT dst, cand, old, held, CASE WHEN low IS NOT NULL AND (old IS NULL OR low<old) THEN low ELSE old END AS now_, CASE WHEN low IS NOT NULL AND (old IS NULL OR low<old) THEN CAST(floor(low/{float(delta)}) AS BIGINT) ELSE held END AS place FROM seen),
best AS (SELECT dst, min(cand) AS cand, count(*) AS n, count(*) FILTER (now_ IS NULL OR cand<now_) AS rel, count(*) FILTER ((now_ IS NULL OR cand<now_) AND (place IS NULL OR place<>floor(cand/{float(delta)}))) AS mov FROM tried GROUP BY dst),
new_ AS (SELECT r.it, r.heavy, r.k, r.id, CASE WHEN t.cand<coalesce(r.dist,t.cand+1) THEN t.cand ELSE r.dist END AS dist, CASE WHEN t.cand<coalesce(r.dist,t.cand+1) THEN CAST(floor(t.cand/{float(delta)}) AS BIGINT) ELSE r.b END AS b, r.hp, CAST(r.a AS INT) AS act, r.again, coalesce(t.n,0) AS n, coalesce(t.rel,0) AS rel, coalesce(t.mov,0) AS mov, CASE WHEN t.cand<coalesce(r.dist,t.cand+1) THEN 1 ELSE 0 END AS brel, CASE WHEN t.cand<coalesce(r.dist,t.cand+1) AND (r.b IS NULL OR r.b<>floor(t.cand/{float(delta)})) THEN 1 ELSE 0 END AS bmov FROM rest r LEFT JOIN best t ON t.dst=r.id)
SELECT *, min(b) OVER () AS nk FROM new_))
"""


PHASE_ROWS = (
    "SELECT CAST(it AS BIGINT) AS phase, ek AS bucket, CAST(sum(act) AS BIGINT) AS active, CAST(sum(n) AS BIGINT) AS requests, count(*) FILTER (n>0) AS targets, CAST(sum(rel) AS BIGINT) AS relaxed, CAST(sum(mov) AS BIGINT) AS moves, CAST(sum(brel) AS BIGINT) AS best_relaxed, CAST(sum(bmov) AS BIGINT) AS best_moves, CAST(sum(again) AS BIGINT) AS again FROM p WHERE it>0 GROUP BY it, ek"
)


def phases(graph_edges: str, delta: float, source: str = "busiest") -> str:
    return machine(graph_edges, delta, source) + f", log_ AS ({PHASE_ROWS}) SELECT dense_rank() OVER (ORDER BY bucket) AS epoch, * FROM log_"


def summary(name: str, graph_edges: str, delta: float, parts: int = 10, source: str = "busiest") -> str:
    """Both modes' rows (graph, delta, parts, mode, n, arcs, epochs, requests, ...) of one run."""
    own = f"(SELECT max(x) AS most, min(x) AS least, sum(x) AS whole FROM (SELECT w.range AS o, coalesce(sum(n),0) AS x FROM range({parts}) w LEFT JOIN (SELECT {hashed('0', 'id')} % {parts} AS o, n FROM p) q ON q.o=w.range GROUP BY 1))"
    slow_own = f"(SELECT sum(x) AS critical FROM (SELECT max(x) AS x FROM (SELECT it, {hashed('0', 'id')} % {parts} AS o, sum(n) AS x FROM p WHERE it>0 GROUP BY 1,2) GROUP BY it))"
    part = f"(((w.range-phase)%{parts}+{parts})%{parts})"
    deal = f"SELECT phase, w.range AS o, ({part}+1)*targets//{parts}-{part}*targets//{parts} AS x FROM log_, range({parts}) w"
    even = f"(SELECT max(x) AS most, min(x) AS least, sum(x) AS whole FROM (SELECT o, sum(x) AS x FROM ({deal}) GROUP BY 1))"
    slow_even = f"(SELECT sum(x) AS critical FROM (SELECT max(x) AS x FROM ({deal}) GROUP BY phase))"
    side = lambda mode, kept, rel, mov, work, slow: (
        f"SELECT '{name}' AS graph, CAST({delta} AS DOUBLE) AS delta, CAST({parts} AS INT) AS parts, '{mode}' AS mode, (SELECT count(DISTINCT src) FROM arcs_) AS n, (SELECT count(*) FROM arcs_) AS arcs, count(DISTINCT bucket) AS epochs, CAST(count(*)-count(DISTINCT bucket) AS BIGINT) AS light_phases, CAST(sum(requests) AS BIGINT) AS raw_requests, CAST(sum(requests-targets) AS BIGINT) AS collisions, CAST(sum(again) AS BIGINT) AS reinserted, (SELECT count(*) FROM arcs_ WHERE w<={delta}) AS light_arcs, CAST(sum({kept}) AS BIGINT) AS requests, CAST(sum({rel}) AS BIGINT) AS relaxed, CAST(sum({mov}) AS BIGINT) AS moves, CAST((SELECT most FROM {work}) AS BIGINT) AS most, CAST((SELECT least FROM {work}) AS BIGINT) AS least, CAST((SELECT whole FROM {work}) AS BIGINT) AS whole, CAST((SELECT critical FROM {slow}) AS BIGINT) AS critical FROM log_"
    )
    both = side("static", "requests", "relaxed", "moves", own, slow_own) + " UNION ALL " + side("dynamic", "targets", "best_relaxed", "best_moves", even, slow_even)
    return machine(graph_edges, delta, source) + f", log_ AS MATERIALIZED ({PHASE_ROWS}) {both}"


def grid(runs: list[tuple[str, str, float, int]], source: str = "busiest") -> str:
    """summary() of several runs (name, edges, delta, parts), one under the other."""
    return " UNION ALL ".join(f"SELECT * FROM ({summary(n, e, d, p, source)})" for n, e, d, p in runs)
