"""DuckDB SQL that the registered queries are compared with: plain definitions, without the engine's shortcuts."""

from __future__ import annotations

CTE: dict[str, tuple[tuple[str, ...], str]] = {}


def cte(name: str, body: str, *needs: str) -> None:
    CTE[name] = (needs, body)


def sql(final: str, *names: str, recursive: bool = False) -> str:
    order: list[str] = []

    def visit(n: str) -> None:
        for m in CTE[n][0]:
            visit(m)
        if n not in order:
            order.append(n)

    for n in names:
        visit(n)
    head = "WITH RECURSIVE " if recursive else "WITH "
    return (head + ",\n".join(f"{n} AS ({CTE[n][1]})" for n in order) + "\n" if order else "") + final


def first_words(column: str, n: int) -> str:
    return f"lower(array_to_string(list_filter(regexp_split_to_array({column}, '\\s+'), lambda x: x <> '')[1:{n}], ' '))"


def grams(source: str, n: int, s: str = "s", key: str = "sid", pad: str = "#") -> str:
    p = f"'{pad * (n - 1)}' || {s} || '{pad * (n - 1)}'" if pad else s
    return f"SELECT DISTINCT {key}, unnest(list_transform(range(1, length({p}) - {n} + 2), lambda k: substring({p}, k, {n}))) AS t FROM {source}"


cte("pieces", r"SELECT doc_id, unnest(regexp_split_to_array(text, '[.\n|]+')) AS piece, unnest(range(1, len(regexp_split_to_array(text, '[.\n|]+')) + 1)) AS i FROM documents")
cte("phrases", f"SELECT sid, s FROM (SELECT doc_id * 100000 + i AS sid, {first_words('piece', 3)} AS s FROM pieces) WHERE s <> ''", "pieces")
cte("heads", f"SELECT doc_id AS sid, {first_words('text', 2)} AS s FROM documents WHERE {first_words('text', 2)} <> ''")
cte("listings", "SELECT p_partkey AS sid, lower(p_brand || ' ' || p_name || ' ' || p_type) AS s FROM part")
cte("bheads", f"SELECT item_id AS sid, {first_words('text', 3)} AS s FROM benchmark WHERE {first_words('text', 3)} <> ''")
cte("urls", "SELECT page_id AS sid, lower(url) AS s FROM pages")
cte("base", "SELECT * FROM phrases WHERE (sid // 100000) % 73 <> 0", "phrases")
cte(
    "feed",
    """SELECT row_number() OVER (ORDER BY sid) AS seq, op, sid, CASE WHEN op <> 'insert' THEN s END AS old_s,
       CASE op WHEN 'insert' THEN s WHEN 'modify' THEN substring(s, 1, 3) || substring(s, 5) END AS new_s
       FROM (SELECT sid, s, CASE WHEN (sid // 100000) % 73 = 0 THEN 'insert' WHEN (sid // 100000) % 73 = 1 AND sid % 100000 % 12 = 0 THEN 'delete'
             WHEN (sid // 100000) % 73 = 2 AND sid % 100000 % 12 = 0 AND length(s) >= 5 THEN 'modify' END AS op FROM phrases) WHERE op IS NOT NULL""",
    "phrases",
)
cte("inserted", "SELECT sid, new_s AS s FROM feed WHERE op = 'insert'", "feed")
cte("after_coll", "SELECT sid, s FROM base WHERE sid NOT IN (SELECT sid FROM feed) UNION ALL SELECT sid, new_s FROM feed WHERE new_s IS NOT NULL", "base", "feed")
for _n in (2, 3, 4):
    cte(f"g{_n}", grams("phrases", _n), "phrases")
cte("gb", grams("base", 3), "base")
cte("ga", grams("after_coll", 3), "after_coll")
cte("gl", grams("listings", 3), "listings")
cte("gh", grams("heads", 3), "heads")
cte("wp", "SELECT DISTINCT sid, unnest(list_filter(regexp_split_to_array(s, '[\\s,;:.]+'), lambda x: x <> '')) AS t FROM phrases", "phrases")


def idf_of(tokens: str, coll: str, out: str = "t, df, log2(1 + n / df) AS idf", extra: str = "") -> str:
    return f"SELECT {out} FROM (SELECT t, count(*) AS df, (SELECT count(*) FROM {coll}) AS n FROM {tokens} GROUP BY t){extra}"


for _g, _c in (("g2", "phrases"), ("g3", "phrases"), ("g4", "phrases"), ("wp", "phrases"), ("gb", "base"), ("ga", "after_coll"), ("gl", "listings"), ("gh", "heads")):
    cte(f"i_{_g}", idf_of(_g, _c), _g, _c)
    cte(f"l_{_g}", f"SELECT sid, sqrt(sum(idf * idf)) AS len, sum(idf) AS l1, count(*)::DOUBLE AS l0 FROM {_g} JOIN i_{_g} USING (t) GROUP BY sid", _g, f"i_{_g}")
cte("io_gb", idf_of("gb", "base", "t, df, greatest(log2((n - df + 0.5) / (df + 0.5)), 0.001) AS idf"), "gb", "base")
cte("lo_gb", "SELECT sid, sqrt(sum(idf * idf)) AS len FROM gb JOIN io_gb USING (t) GROUP BY sid", "gb", "io_gb")


def sample(k: int, where: str = "true") -> str:
    return f"SELECT sid AS qid, s AS q FROM inserted WHERE {where} ORDER BY md5(sid::VARCHAR), sid LIMIT {k}"


#: Queries of a registered search, as many as the published experiments take.
QUERIES = 100
cte("queries", sample(QUERIES), "inserted")
cte("q_short", sample(QUERIES, "length(s) <= 10"), "inserted")
cte("q_mid", sample(QUERIES, "length(s) BETWEEN 11 AND 17"), "inserted")
cte("q_long", sample(QUERIES, "length(s) >= 18"), "inserted")
cte("heads_q", "SELECT sid AS qid, s AS q FROM heads WHERE sid % 50 = 0", "heads")
# listings asked for with their fourth character left out
cte("listing_q", "SELECT sid AS qid, substring(s, 1, 3) || substring(s, 5) AS q FROM listings WHERE sid % 50 = 0", "listings")


def vectors(name: str, queries: str, idf: str, coll: str, unseen: str = "log2(1 + n)") -> None:
    """CTEs {name} (qid, t, idf) and {name}_l (qid, lq, l1, l0)."""
    cte(f"{name}_t", grams(queries, 3, "q", "qid"), queries)
    cte(name, f"SELECT qid, t, coalesce(idf, (SELECT {unseen} FROM (SELECT count(*)::DOUBLE AS n FROM {coll}))) AS idf FROM {name}_t LEFT JOIN {idf} USING (t)", f"{name}_t", idf, coll)
    cte(f"{name}_l", f"SELECT qid, sqrt(sum(idf * idf)) AS lq, sum(idf) AS l1, count(*)::DOUBLE AS l0 FROM {name} GROUP BY qid", name)


def scores(name: str, vec: str, tokens: str, lens: str) -> None:
    """CTE {name} (qid, sid, score): every pair that shares a token."""
    cte(name, f"SELECT qid, sid, x / (lq * len) AS score FROM (SELECT qid, sid, sum(idf * idf) AS x FROM {vec} JOIN {tokens} USING (t) GROUP BY qid, sid) JOIN {vec}_l USING (qid) JOIN {lens} USING (sid)", vec, f"{vec}_l", tokens, lens)


vectors("v", "queries", "i_gb", "base")
scores("sc", "v", "gb", "l_gb")
for _q in ("short", "mid", "long"):
    vectors(f"v_{_q}", f"q_{_q}", "i_gb", "base")
    scores(f"sc_{_q}", f"v_{_q}", "gb", "l_gb")
vectors("vo", "queries", "io_gb", "base", "greatest(log2((n - 1 + 0.5) / (1 + 0.5)), 0.001)")
scores("sco", "vo", "gb", "lo_gb")
vectors("vh", "heads_q", "i_gh", "heads")
scores("sch", "vh", "gh", "l_gh")
vectors("vl", "listing_q", "i_gl", "listings")
scores("scl", "vl", "gl", "l_gl")
# exact scores after the feed
vectors("va", "queries", "i_ga", "after_coll")
scores("sca", "va", "ga", "l_ga")

cte("merged", "SELECT coalesce(b.t, a.t) AS t, coalesce(b.df, 0) AS df_old, coalesce(a.df, 0) AS df_new, b.idf AS idf_b, a.idf AS idf_a FROM i_gb b FULL JOIN i_ga a ON a.t = b.t", "i_gb", "i_ga")
cte("old_t", "SELECT DISTINCT sid, unnest(list_transform(range(1, length(old_s) + 3), lambda k: substring('##' || old_s || '##', k, 3))) AS t FROM feed WHERE old_s IS NOT NULL", "feed")
cte("new_t", "SELECT DISTINCT sid, unnest(list_transform(range(1, length(new_s) + 3), lambda k: substring('##' || new_s || '##', k, 3))) AS t FROM feed WHERE new_s IS NOT NULL", "feed")


def lazy(tag: str, rho: float) -> None:
    """CTEs of the index after the whole feed as one batch: {tag} idfs, {tag}_len lengths, {tag}_aff affected ids."""
    dev = "greatest(idf_a / idf_b, idf_b / idf_a)"
    cte(tag, f"SELECT t, df_new AS df, CASE WHEN idf_b IS NULL OR {dev} > {rho} + 1e-12 THEN idf_a ELSE idf_b END AS idf, idf_a AS idf_now, coalesce({dev} > {rho} + 1e-12, false) AS moved FROM merged WHERE df_new > 0", "merged")
    cte(f"{tag}_len", f"SELECT sid, sqrt(sum(idf * idf)) AS len FROM ga JOIN {tag} USING (t) GROUP BY sid", "ga", tag)
    cte(f"{tag}_aff", f"SELECT DISTINCT sid FROM ga JOIN {tag} USING (t) WHERE moved", "ga", tag)
    vectors(f"{tag}_v", "queries", tag, "after_coll")
    scores(f"{tag}_sc", f"{tag}_v", "ga", f"{tag}_len")


RHOS = (1.01, 1.02, 1.03, 1.04, 1.05, 1.1)
for _r in RHOS:
    lazy(f"z{round(_r * 100)}", _r)
lazy("z100", 1.0)


def tight(tau: float, rho: float) -> str:
    return f"({tau} / ({tau} + power({rho}, 4) * (1 - {tau})))"


def accuracy(found: str, true: str, queries: str = "queries") -> str:
    """Measures of two sets (qid, sid, score), each a sub-select."""
    return f"""SELECT avg(CASE WHEN tr > 0 THEN hits / tr ELSE 1.0 END) AS recall, avg(CASE WHEN fo > 0 THEN hits / fo ELSE 1.0 END) AS precision,
       coalesce(sum(err) / sum(hits), 0.0) AS are, avg(tr) AS mean_true FROM (
       SELECT q.qid, coalesce(count(*) FILTER (f.score IS NOT NULL AND x.score IS NOT NULL), 0)::DOUBLE AS hits, count(f.score) AS fo, count(x.score) AS tr,
              coalesce(sum(abs(f.score - x.score) / x.score), 0) AS err
       FROM {queries} q LEFT JOIN (({found}) f FULL JOIN ({true}) x ON f.qid = x.qid AND f.sid = x.sid) ON q.qid = coalesce(f.qid, x.qid) GROUP BY q.qid)"""
