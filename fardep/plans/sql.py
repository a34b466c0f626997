"""DuckDB SQL for the queries of fardep.plans.queries: brute force where the engine uses a closed form. Built by composing
common table expressions; nothing here calls the engine."""

from __future__ import annotations

import math


def doc_tokens(name: str = "tok", where: str = "TRUE") -> str:
    return f"""{name} AS (
        SELECT doc_id, text, lang, source, t, len(t) AS n FROM (
            SELECT doc_id, text, lang, source, list_filter(string_split_regex(lower(text), '[ \\t\\n\\r]+'), lambda x: x <> '') AS t FROM documents WHERE {where}
        )
    )"""


def chunks(length: int, mode: str = "cover", stride: int | None = None, name: str = "ch") -> str:
    n = length
    if mode == "cover":
        at = f"CASE WHEN ceil(n / {n}.0) = 1 THEN 0 ELSE c * (n - {n}) // (ceil(n / {n}.0)::BIGINT - 1) END"
        rows = f"SELECT *, unnest(range(ceil(n / {n}.0)::BIGINT)) AS c FROM tok WHERE n >= {n}"
    elif mode == "anchors3":
        at = "s"
        rows = f"SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY s) - 1 AS c FROM (SELECT *, unnest(list_distinct([0, (n - {n}) // 2, n - {n}])) AS s FROM tok WHERE n >= {n})"
    else:
        at = "s"
        rows = f"SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY s) - 1 AS c FROM (SELECT *, unnest(list_distinct(list_concat(range(0, n - {n} + 1, {stride or n}), [n - {n}]))) AS s FROM tok WHERE n >= {n})"
    return f"""{name} AS (
        SELECT doc_id || ':' || start AS chunk_id, doc_id, c::INT AS chunk_no, start::INT AS start, {n} AS n_tokens, list_slice(t, start + 1, start + {n}) AS tokens, lang, source
        FROM (SELECT *, ({at})::BIGINT AS start FROM ({rows}))
    )"""


def lexical(ks: tuple[int, ...], beta: float = 4.0, alpha: float = 1.0, source: str = "ch", idf: bool = False) -> str:
    """Every pair of the attention matrix, then mean and variance of the far ones: (chunk_id, k, n_pairs, attn_mean, ...)."""
    w = f"exp({beta} * coalesce(f.idf, 1.0))" if idf else repr(math.exp(beta))
    join = "LEFT JOIN idf f ON f.token = a.token" if idf else ""
    return f"""pos AS (SELECT chunk_id, unnest(tokens) AS token, unnest(range(len(tokens))) AS i FROM {source}),
    att AS (
        SELECT chunk_id, i, j, w / sum(w) OVER (PARTITION BY chunk_id, i) AS m FROM (
            SELECT a.chunk_id, a.i, b.i AS j, CASE WHEN a.token = b.token THEN {w} ELSE 1.0 END AS w
            FROM pos a JOIN pos b ON a.chunk_id = b.chunk_id AND b.i <= a.i {join}
        )
    ),
    {far_stats(ks, alpha)}"""


def far_stats(ks: tuple[int, ...], alpha: float = 1.0) -> str:
    return f"""lds AS (
        SELECT *, attn_mean - {alpha} * attn_var AS lds, round((attn_mean - {alpha} * attn_var) * 1e10)::BIGINT AS lds_q FROM (
            SELECT chunk_id, k, count(*)::BIGINT AS n_pairs, avg(m) AS attn_mean, var_pop(m) AS attn_var
            FROM att JOIN (SELECT unnest([{', '.join(map(str, ks))}])::INT AS k) ON i - j > k GROUP BY chunk_id, k
        )
    )"""


def ranked(ties: str = "min", order: str = "points") -> str:
    v = "lds_q" if order == "points" else "-lds_q"
    same = f"(count(*) OVER (PARTITION BY k, {v}))"
    low = f"rank() OVER (PARTITION BY k ORDER BY {v})"
    rank = {"min": low, "max": f"{low} + {same} - 1", "avg": f"({low} + ({same} - 1) / 2.0)::DOUBLE", "dense": f"dense_rank() OVER (PARTITION BY k ORDER BY {v})", "ordinal": f"row_number() OVER (PARTITION BY k ORDER BY {v}, chunk_id)"}[ties]
    return f"rk AS (SELECT chunk_id, k, {rank if ties == 'avg' else f'({rank})::BIGINT'} AS rnk FROM lds)"


FINAL = "fin AS (SELECT chunk_id, sum(rnk)::BIGINT AS score, count(*)::BIGINT AS n_scales FROM rk GROUP BY chunk_id)"


def top(share: float = 0.5, name: str = "kept", source: str = "fin") -> str:
    return f"{name} AS (SELECT * EXCLUDE (r, c) FROM (SELECT *, row_number() OVER (ORDER BY score DESC, chunk_id) AS r, count(*) OVER () AS c FROM {source}) WHERE r <= ceil(round(c * {share}, 9)))"


def batches(n: int, seed: int = 42, source: str = "kept") -> str:
    return f"""bat AS (
        SELECT (r // {n})::BIGINT AS batch_id, (r % {n} + 1)::INT AS slot, chunk_id
        FROM (SELECT chunk_id, row_number() OVER (ORDER BY md5('{seed}:' || chunk_id), chunk_id) - 1 AS r, count(*) OVER () AS c FROM {source}) WHERE r // {n} < c // {n}
    )"""


def fraction(key: str) -> str:
    return f"(('0x' || substr(md5({key}), 1, 8))::BIGINT / 4294967296.0)"


def strategy(mix: dict[str, float], seed: int = 42, key: str = "batch_id") -> str:
    names, total, run, cases = [n for n in sorted(mix) if mix[n] > 0], sum(mix.values()), 0.0, ""
    for n in names[:-1]:
        run += mix[n] / total
        cases += f" WHEN {fraction(f"'mix:{seed}:' || {key}")} < {run} THEN '{n}'"
    return f"CASE{cases} ELSE '{names[-1]}' END" if cases else f"'{names[-1]}'"


def samples(mix: dict[str, float], seed: int = 42, name: str = "smp", parts: int = 2) -> str:
    size = f"len(tokens) * {{}} // {parts}"
    return f"""half AS (
        SELECT b.*, {strategy(mix, seed, 'b.batch_id')} AS strategy, h.half, list_slice(tokens, {size.format('(half - 1)')} + 1, {size.format('half')}) AS part
        FROM bat b JOIN ch USING (chunk_id), (SELECT unnest(range(1, {parts + 1})) AS half) h
    ),
    laid AS (
        SELECT *, CASE strategy WHEN 'concat' THEN slot ELSE half END AS p1, CASE WHEN strategy = 'concat' THEN half WHEN strategy = 'mirrored' AND half % 2 = 0 THEN -slot ELSE slot END AS p2 FROM half
    ),
    {name} AS (
        SELECT batch_id AS sample_id, strategy, count(DISTINCT slot)::INT AS n_docs, sum(len(part))::INT AS n_tokens, flatten(list(part ORDER BY p1, p2)) AS tokens
        FROM laid GROUP BY batch_id, strategy
    )"""


def ratio_batches(n: int, seed: int = 42, source: str = "kept") -> str:
    """Batches of n with one half from either domain."""
    return f"""dm AS (SELECT chunk_id, domain, row_number() OVER (PARTITION BY domain ORDER BY md5('{seed}:' || chunk_id), chunk_id) - 1 AS r FROM {source} JOIN
        (SELECT chunk_id, CASE WHEN try_cast(regexp_extract(source, '(\\d+)$', 1) AS INT) % 2 = 0 THEN 'A' ELSE 'B' END AS domain FROM ch) USING (chunk_id)),
    nb AS (SELECT (r // {n // 2})::BIGINT AS batch_id, (r % {n // 2} + 1 + CASE domain WHEN 'B' THEN {n // 2} ELSE 0 END)::INT AS slot, chunk_id FROM dm),
    bat AS (SELECT * FROM nb WHERE batch_id IN (SELECT batch_id FROM nb GROUP BY 1 HAVING count(*) = {n}))"""


def apart_batches(n: int, seed: int = 42, source: str = "kept") -> str:
    """Batches of n chunks of different documents."""
    return f"""oa AS (SELECT chunk_id, row_number() OVER (ORDER BY md5('{seed}:' || split_part(chunk_id, ':', 1)), chunk_id) - 1 AS r, (count(*) OVER () // {n}) AS w FROM {source}),
    bat AS (SELECT (r % w)::BIGINT AS batch_id, (r // w + 1)::INT AS slot, chunk_id FROM oa WHERE r < w * {n})"""


def query(*parts: str, select: str) -> str:
    return "WITH " + ",\n    ".join(p.strip() for p in parts) + "\n    " + select


def cache_ppl(contexts: tuple[int, ...], train: str, buckets: int, lambdas=(0.5, 0.2, 0.3), delta: float = 0.5) -> list[str]:
    """train: name of a table of (sample_id, tokens); evaluation rows come from a table ev (doc_id, corpus, t, n)."""
    l1, l2, l3 = lambdas
    return [
        f"tr AS (SELECT sample_id AS s, unnest(tokens) AS token, unnest(range(len(tokens))) AS i FROM {train})",
        "uni AS (SELECT token, count(*) AS c FROM tr GROUP BY token)",
        "tot AS (SELECT sum(c) AS t, count(*) AS v FROM uni)",
        "pr AS (SELECT * FROM (SELECT token, lag(token) OVER (PARTITION BY s ORDER BY i) AS prev FROM tr) WHERE prev IS NOT NULL)",
        "bi AS (SELECT prev, token, count(*) AS cb FROM pr GROUP BY ALL)",
        "cx AS (SELECT prev, count(*) AS cp FROM pr GROUP BY ALL)",
        f"bk AS (SELECT unnest(range({buckets})) AS b)",
        "hit AS (SELECT floor(log2(x.i - y.i))::BIGINT AS b, count(*) AS m FROM tr x JOIN tr y ON x.s = y.s AND x.token = y.token AND y.i < x.i GROUP BY ALL)",
        "siz AS (SELECT b, sum(greatest(least(i, (2 ** (b + 1))::BIGINT - 1) - (2 ** b)::BIGINT + 1, 0)) AS m FROM tr, bk GROUP BY b)",
        "rate AS (SELECT b, CASE WHEN siz.m > 0 THEN coalesce(hit.m, 0) / siz.m ELSE 0 END AS r FROM siz LEFT JOIN hit USING (b))",
        "wt AS (SELECT b, CASE WHEN sum(r) OVER () > 0 THEN r / sum(r) OVER () ELSE 0 END AS w FROM rate)",
        f"win AS (SELECT context || ':' || doc_id || ':' || st AS s, corpus, context, list_slice(t, st + 1, st + context) AS w FROM (SELECT *, unnest(range(0, n, context)) AS st FROM ev, (SELECT unnest([{', '.join(map(str, contexts))}]) AS context) WHERE n > 0))",
        "et AS (SELECT s, corpus, context, unnest(w) AS token, unnest(range(len(w))) AS i FROM win)",
        "ep AS (SELECT *, lag(token) OVER (PARTITION BY s ORDER BY i) AS prev FROM et)",
        "eh AS (SELECT x.s, x.i, floor(log2(x.i - y.i))::BIGINT AS b, count(*) AS m FROM et x JOIN et y ON x.s = y.s AND x.token = y.token AND y.i < x.i GROUP BY ALL)",
        "len AS (SELECT i, b, w, greatest(least(i, (2 ** (b + 1))::BIGINT - 1) - (2 ** b)::BIGINT + 1, 0) AS z FROM (SELECT DISTINCT i FROM et), wt)",
        "live AS (SELECT i, sum(CASE WHEN z > 0 THEN w ELSE 0 END) AS wsum FROM len GROUP BY i)",
        "near AS (SELECT eh.s, eh.i, sum(w * m / z) AS near FROM eh JOIN len ON len.i = eh.i AND len.b = eh.b WHERE z > 0 GROUP BY ALL)",
        f"""lp AS (
            SELECT corpus, context, ln({l1} * u + CASE WHEN cp IS NULL THEN {l2} * u ELSE {l2} * coalesce(cb, 0) / cp END + CASE WHEN wsum > 0 THEN {l3} * coalesce(near, 0) / wsum ELSE {l3} * u END) AS lp
            FROM (SELECT ep.*, (coalesce(c, 0) + {delta}) / (tot.t + {delta} * (tot.v + 1)) AS u FROM ep LEFT JOIN uni USING (token), tot WHERE i > 0) x
            LEFT JOIN cx USING (prev) LEFT JOIN bi USING (prev, token) LEFT JOIN live USING (i) LEFT JOIN near USING (s, i)
        )""",
        "ppl AS (SELECT corpus, context::INT AS context, count(*)::BIGINT AS n_tokens, round(exp(-avg(lp)), 6) AS ppl FROM lp GROUP BY corpus, context)",
    ]
