"""SQL (DuckDB) building blocks that repeat the engine's integer results."""

from __future__ import annotations

C1 = """
c1b AS (SELECT user_id AS piece_id, CAST((epoch_us(ts) - 1704067200000000) // 6480000000 AS INT) AS beat, max(least(CAST(floor(value / 10) AS INT), 35)) AS pitch
    FROM events WHERE ts IS NOT NULL AND value IS NOT NULL AND user_id IS NOT NULL GROUP BY 1, 2),
c1n AS (SELECT *, lead(beat, 1, 400) OVER (PARTITION BY piece_id ORDER BY beat) AS nxt FROM c1b),
c1l AS (SELECT piece_id, list(pitch ORDER BY beat, i) AS line FROM (SELECT piece_id, beat, pitch, unnest(range(beat, nxt)) AS i FROM c1n) GROUP BY piece_id)"""

LETTERS = "list_transform(list_filter(string_split(regexp_replace(lower(coalesce(text, '')), '[^a-z]', '', 'g'), ''), lambda c: c <> ''), lambda c: ascii(c) - 97)"
C4 = f"c4l AS (SELECT doc_id AS piece_id, {LETTERS} AS line FROM documents)"


def collapsed(x: str) -> str:
    return f"list_filter({x}, lambda x_, i_: i_ = 1 OR x_ <> {x}[i_ - 1])"


def segments(lines: str = "c1l", width: int = 8, step: int = 1, key: str = "piece_id") -> str:
    """(key, off, seg)."""
    return f"SELECT {key}, i AS off, line[i + 1 : i + {width}] AS seg FROM (SELECT {key}, line, unnest(range(0, len(line) - {width - 1}, {step})) AS i FROM {lines} WHERE len(line) >= {width})"


def codebook(d: int = 16, width: int = 8) -> str:
    """CTEs c1l, c1s, dic, cb."""
    return f"""{C1},
c1s AS ({segments("c1l", width)}),
dic AS (SELECT seg, count(*) AS weight FROM c1s GROUP BY seg),
frm AS (SELECT {collapsed("seg")} AS form, sum(weight) AS total, list(seg ORDER BY weight DESC, seg)[1] AS seg FROM dic GROUP BY 1),
cb AS (SELECT row_number() OVER (ORDER BY total DESC, seg) - 1 AS cid, seg, total FROM frm ORDER BY total DESC, seg LIMIT {d})"""


def warp(pairs: str, out: str, width: int = 8, a: str = "seg", b: str = "cen", keep: str = "cid") -> str:
    """CTEs that add d, the warping distance of list columns a and b of `pairs`; one CTE a row of the table."""
    cost = lambda i, j: f"abs({a}[{i}] - {b}[{j}])"
    first = ", ".join(f"{cost(1, 1)} AS r1_1" if j == 1 else f"r1_{j - 1} + {cost(1, j)} AS r1_{j}" for j in range(1, width + 1))
    parts = [f"{out}_1 AS (SELECT {a}, {b}, {keep}, {first} FROM {pairs})"]
    for i in range(2, width + 1):
        cells = [f"r{i - 1}_1 + {cost(i, 1)} AS r{i}_1"] + [f"least(r{i - 1}_{j}, r{i - 1}_{j - 1}, r{i}_{j - 1}) + {cost(i, j)} AS r{i}_{j}" for j in range(2, width + 1)]
        parts.append(f"{out}_{i} AS (SELECT {a}, {b}, {keep}, {', '.join(cells)} FROM {out}_{i - 1})")
    parts.append(f"{out} AS (SELECT {a}, {keep}, r{width}_{width} AS d FROM {out}_{width})")
    return ",\n".join(parts)


def assigned(d: int = 16, width: int = 8, distance: str = "warp") -> str:
    """codebook() plus asg(seg, cid, d)."""
    pairs = "prs AS (SELECT dic.seg AS seg, cb.seg AS cen, cid FROM dic CROSS JOIN cb)"
    if distance == "warp":
        dist = warp("prs", "wd", width)
    else:
        dist = f"wd AS (SELECT seg, cid, {' + '.join(f'(seg[{i}] - cen[{i}]) ** 2' for i in range(1, width + 1))} AS d FROM prs)"
    return f"{codebook(d, width)},\n{pairs},\n{dist},\nasg AS (SELECT seg, cid, d FROM (SELECT *, row_number() OVER (PARTITION BY seg ORDER BY d, cid) AS rn FROM wd) WHERE rn = 1)"


def postings(d: int = 16) -> str:
    """assigned() plus post(piece_id, cid, n) and stat(piece_id, n_segments)."""
    return assigned(d) + ",\npost AS (SELECT piece_id, cid, count(*) AS n FROM c1s JOIN asg USING (seg) GROUP BY 1, 2),\nstat AS (SELECT piece_id, greatest(0, len(line) - 7) AS n_segments FROM c1l)"


def excerpts(lines: str = "c1l", count: int = 100, part: str = "0.125", salt: int = 1) -> str:
    return f"""
qa AS (SELECT piece_id, line, row_number() OVER (ORDER BY piece_id) - 1 AS place, count(*) OVER () AS n_all FROM {lines} WHERE len(line) >= 16),
qb AS (SELECT i AS query_id, piece_id AS truth_id, line, greatest(8, CAST(floor(len(line) * {part}) AS INT)) AS ln FROM range({count}) t(i) JOIN qa ON (i * 1000003 + {salt}) % n_all = place),
qs AS (SELECT query_id, truth_id, line[(query_id * 7919 + {salt * 104729}) % (len(line) - ln + 1) + 1 : (query_id * 7919 + {salt * 104729}) % (len(line) - ln + 1) + ln] AS line FROM qb)"""


def scored(d: int = 16, penalty: str = "max_dim", mismatch: bool = True, versions: int = 1) -> str:
    """postings(), excerpts() and sc(query_id, version, piece_id, score, covered, dims)."""
    vers = f"vs AS (SELECT query_id, j AS version, line[j + 1 :] AS line FROM qs CROSS JOIN range({versions}) t(j))"
    qpost = "qp AS (SELECT query_id, version, cid, count(*) AS q FROM (SELECT query_id, version, line[i + 1 : i + 8] AS seg FROM (SELECT *, unnest(range(0, len(line) - 7)) AS i FROM vs)) JOIN asg USING (seg) GROUP BY 1, 2, 3)"
    qstat = "qt AS (SELECT query_id, version, sum(q) AS t, count(*) AS dims FROM qp GROUP BY 1, 2)"
    m = {"max_dim": "(SELECT 1 + max(n) FROM post)", "infinite": "(SELECT 1 + max(n) FROM post)", "dominating": "(SELECT 1 + max(n_segments) FROM stat) + (SELECT max(t) FROM qt)"}.get(penalty, "0")
    base = {"shortfall": "t", "query": "t", "zero": "0"}.get(penalty, f"dims * ({m})")
    none = {"shortfall": "q", "query": "q", "zero": "0"}.get(penalty, f"({m})")
    cost = {"shortfall": "q - n", "query": "q", "zero": "0"}.get(penalty, f"({m})")
    seen = "n" if mismatch else "0"
    less = "n_segments" if mismatch else "0"
    sc = f"""hit AS (SELECT query_id, version, piece_id, sum(CASE WHEN n >= q THEN q ELSE -({cost}) END + {none} + {seen}) AS gain, sum(CASE WHEN n >= q THEN 1 ELSE 0 END) AS covered FROM post JOIN qp USING (cid) GROUP BY 1, 2, 3),
sc AS (SELECT query_id, version, piece_id, gain - {base} - {less} AS score, covered, dims FROM hit JOIN qt USING (query_id, version) JOIN stat USING (piece_id){" WHERE covered = dims" if penalty == "infinite" else ""})"""
    return f"{postings(d)},{excerpts()},\n{vers},\n{qpost},\n{qstat},\n{sc}"


def top(source: str, k: int = 10, order: str = "score DESC", keys: str = "query_id") -> str:
    return f"SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY {keys} ORDER BY {order}, piece_id) AS rank FROM ({source})) WHERE rank <= {k}"


ANSWER = "CAST(query_id AS BIGINT) AS query_id, CAST(rank AS BIGINT) AS rank, CAST(piece_id AS BIGINT) AS piece_id, CAST(score AS BIGINT) AS score"


def answers(d: int = 16, penalty: str = "max_dim", mismatch: bool = True, versions: int = 1, k: int = 10) -> str:
    best = "SELECT query_id, piece_id, max(score) AS score FROM sc GROUP BY 1, 2"
    return f"WITH {scored(d, penalty, mismatch, versions)} SELECT {ANSWER} FROM ({top(best, k)})"


def grams(lines: str, q: int = 3, key: str = "piece_id") -> str:
    return f"SELECT {key}, seg AS gram, count(*) AS n FROM ({segments(lines, q, 1, key)}) GROUP BY 1, 2"


def gram_scores(q: int = 3, mode: str = "set", runs: bool = False) -> str:
    lines, asked = "c1l", "qs"
    pre = f"WITH {C1},{excerpts()}"
    if runs:
        pre += f", c1r AS (SELECT piece_id, {collapsed('line')} AS line FROM c1l), qr AS (SELECT query_id, {collapsed('line')} AS line FROM qs)"
        lines, asked = "c1r", "qr"
    score = "sum(least(a.n, b.n))" if mode == "bag" else "count(*)"
    pre += f", ga AS ({grams(lines, q)}), gq AS ({grams(asked, q, 'query_id')}), gs AS (SELECT query_id, piece_id, {score} AS score FROM ga a JOIN gq b USING (gram) GROUP BY 1, 2)"
    if mode == "all":
        pre += ", gn AS (SELECT query_id, count(*) AS size FROM gq GROUP BY 1), gz AS (SELECT gs.* FROM gs JOIN gn USING (query_id) WHERE score = size)"
    return f"{pre} SELECT {ANSWER} FROM ({top('SELECT * FROM ' + ('gz' if mode == 'all' else 'gs'))})"
