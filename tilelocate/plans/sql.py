"""Parts of oracle SQL: common table expressions that several oracles share."""

from __future__ import annotations


def md5_int(text: str, first: int = 1, digits: int = 8) -> str:
    return f"CAST('0x' || substr(md5({text}), {first}, {digits}) AS BIGINT)"


def md5_normal(text: str) -> str:
    return "(" + " + ".join(md5_int(text, 1 + 2 * k, 2) for k in range(4)) + " - 510)"


def with_(*parts: str) -> str:
    seen = dict.fromkeys(parts)
    return "WITH " + ",\n".join(seen) + "\n"


COMPS = """comps AS MATERIALIZED (SELECT feature_id, tile_id, image_id, d, CAST(floor(CAST(x AS DOUBLE) * 10000 + 0.5) AS BIGINT) AS v
 FROM (SELECT vec_id AS feature_id, vec_id // 5 AS tile_id, (vec_id // 5) % 64 AS image_id, unnest(range(len(embedding))) AS d, unnest(embedding) AS x FROM embeddings))"""


def noisy(sigma: int, name: str = "ncomps") -> str:
    n = md5_normal("'noise:' || feature_id || ':' || d")
    v = f"v + CAST(floor(({n} * {sigma}) / 148.0) AS BIGINT)" if sigma else "v"
    return f"{name} AS MATERIALIZED (SELECT feature_id, tile_id, image_id, d, {v} AS v FROM comps)"


def planes(bits: int = 64, d: int = 64) -> str:
    w = md5_normal("'plane:int_irwin:0:' || b || ':' || j")
    return f"planes AS MATERIALIZED (SELECT CAST(b AS INTEGER) AS b, CAST(j AS INTEGER) AS j, {w} AS w FROM range({bits}) t(b), range({d}) s(j))"


def codes(comps: str = "comps", name: str = "codes", bits: int = 64) -> str:
    cols = ", ".join(f"max(CASE WHEN k = {k} THEN c END) AS c{k}" for k in range(bits // 16))
    return f"""{name}_dots AS (SELECT feature_id, tile_id, image_id, b, sum(v * w) >= 0 AS o FROM {comps} JOIN planes ON d = j GROUP BY ALL),
{name}_chunks AS MATERIALIZED (SELECT feature_id, tile_id, image_id, b // 16 AS k, CAST(sum(CASE WHEN o THEN 1 << (b % 16) ELSE 0 END) AS INTEGER) AS c FROM {name}_dots GROUP BY feature_id, tile_id, image_id, b // 16),
{name} AS MATERIALIZED (SELECT feature_id, tile_id, image_id, {cols} FROM {name}_chunks GROUP BY ALL)"""


def hd(a: str = "a", b: str = "b", chunks: int = 4) -> str:
    return "(" + " + ".join(f"bit_count(xor({a}.c{k}, {b}.c{k}))" for k in range(chunks)) + ")"


def matches(r: int, where: str = "true", q: str = "ncodes", chunks: int = 4) -> str:
    """All pairs within r, by comparing everything."""
    return f"""matches AS MATERIALIZED (SELECT a.tile_id AS query_id, a.feature_id AS qfeature, a.image_id AS qimage, b.feature_id, b.tile_id, b.image_id, CAST({hd(chunks=chunks)} AS INTEGER) AS hd
 FROM {q} a, codes b WHERE ({where}) AND {hd(chunks=chunks)} <= {r})"""


RANKS = f"ranks AS (SELECT id AS image_id, row_number() OVER (ORDER BY {md5_int("'image:' || id")}, id) - 1 AS image_rank FROM range(64) t(id))"


def top(votes: str, name: str = "best", n: int = 1, by: str = "votes DESC") -> str:
    return f"{name} AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY {by}, tile_id) AS rank FROM {votes}) WHERE rank <= {n})"


VOTES = "votes AS (SELECT query_id, tile_id, count(DISTINCT qfeature) AS votes FROM matches GROUP BY ALL)"


def draws(runs: int = 10, per_run: int = 100, first_seed: int = 0) -> str:
    text = f"'draw:' || (id // {per_run} + {first_seed}) || ':' || (id % {per_run})"
    return f"draws AS MATERIALIZED (SELECT id AS query_id, id // {per_run} AS run, id // {per_run} + {first_seed} AS seed, {md5_int(text, 1)} AS u, {md5_int(text, 9)} AS ux, {md5_int(text, 17)} AS uy FROM range({runs * per_run}) t(id))"


def lloyd(k: int, iters: int = 3) -> str:
    h = md5_int("'init:' || feature_id")
    out = [f"""starts AS (SELECT feature_id, row_number() OVER (ORDER BY {h}, feature_id) - 1 AS word_id FROM (SELECT DISTINCT feature_id FROM comps) QUALIFY word_id < {k}),
words0 AS MATERIALIZED (SELECT CAST(word_id AS INTEGER) AS word_id, d, v FROM comps JOIN starts USING (feature_id))"""]
    for i in range(iters):
        out.append(assign(f"words{i}", "comps", f"assign{i}"))
        out.append(f"""words{i + 1} AS MATERIALIZED (SELECT w.word_id, w.d, CAST(COALESCE(s.v, w.v) AS BIGINT) AS v FROM words{i} w LEFT JOIN
 (SELECT word_id, d, sum(v) // count(*) AS v FROM assign{i} JOIN comps USING (feature_id) GROUP BY word_id, d) s ON s.word_id = w.word_id AND s.d = w.d)""")
    return ",\n".join(out)


def assign(words: str, comps: str, name: str) -> str:
    return f"""{name} AS MATERIALIZED (SELECT feature_id, tile_id, image_id, word_id, dist FROM (SELECT c.feature_id, c.tile_id, c.image_id, w.word_id, CAST(sum((c.v - w.v) * (c.v - w.v)) AS BIGINT) AS dist
 FROM {comps} c JOIN {words} w ON c.d = w.d GROUP BY ALL) QUALIFY row_number() OVER (PARTITION BY feature_id ORDER BY dist, word_id) = 1)"""


def hist(assigned: str, name: str, key: str = "tile_id") -> str:
    return f"{name} AS MATERIALIZED (SELECT {key}, word_id, n, n / sum(n) OVER (PARTITION BY {key}) AS tf FROM (SELECT {key}, word_id, count(*) AS n FROM {assigned} GROUP BY ALL))"


def bow_scores(q: str = "qhist", r: str = "rhist", metric: str = "l1", name: str = "scores") -> str:
    s = {"l1": "2 - 2 * sum(least(p.tf, q.tf))", "intersect": "1 - sum(least(p.tf, q.tf))", "chi2": "2 - 4 * sum(p.tf * q.tf / (p.tf + q.tf))", "l2": "any_value(p2) + any_value(q2) - 2 * sum(p.tf * q.tf)", "cosine": "1 - sum(p.tf * q.tf) / sqrt(any_value(p2) * any_value(q2))"}[metric]
    return f"""{name} AS MATERIALIZED (SELECT p.query_id, q.tile_id, round({s}, 9) AS dist FROM
 (SELECT tile_id AS query_id, word_id, tf, sum(tf * tf) OVER (PARTITION BY tile_id) AS p2 FROM {q}) p JOIN
 (SELECT tile_id, word_id, tf, sum(tf * tf) OVER (PARTITION BY tile_id) AS q2 FROM {r}) q ON p.word_id = q.word_id GROUP BY p.query_id, q.tile_id)"""
