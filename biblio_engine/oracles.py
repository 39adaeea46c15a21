"""SQL for DuckDB, written from the definitions and not from the plans: fragments that queries' oracles share.

A fragment is a list of (name, body) common table expressions.
"""

from __future__ import annotations

from .functions.text import ERROR_MIXES, STOPWORDS, SYLLABLES

S, THETA = 64, 0.1


def ctes(*fragments, final: str) -> str:
    parts: dict[str, str] = {}
    for f in fragments:
        parts.update(f)
    return "WITH " + ",\n".join(f"{n} AS ({b})" for n, b in parts.items()) + "\n" + final


def recursive(*fragments, final: str) -> str:
    """As ``ctes``, with recursive expressions among the fragments."""
    return "WITH RECURSIVE" + ctes(*fragments, final=final).removeprefix("WITH")


def matched(src: str, a: str, b: str):
    """Jaro's matches character by character: matched (query, a, b, m, moved) of pairs (query, a, b)."""
    reach = "list_filter(generate_series(greatest(i + 1 - w, 1), least(i + 1 + w, length(b))), lambda p: substr(b, p, 1) = substr(a, (i + 1)::INTEGER, 1) AND NOT list_contains(taken, p))"
    return [
        ("walk", f"""SELECT query, {a} AS a, {b} AS b, 0::BIGINT AS i, greatest(greatest(length({a}), length({b})) // 2 - 1, 0) AS w, []::BIGINT[] AS taken, '' AS got FROM {src}
          UNION ALL SELECT query, a, b, i + 1, w, CASE WHEN p IS NULL THEN taken ELSE list_append(taken, p) END, CASE WHEN p IS NULL THEN got ELSE got || substr(a, (i + 1)::INTEGER, 1) END FROM (SELECT *, list_min({reach}) AS p FROM walk WHERE i < length(a))"""),
        ("matched", "SELECT query, a, b, len(taken) AS m, len(list_filter(generate_series(1, len(taken)), lambda k: substr(got, k::INTEGER, 1) <> substr(b, (list_sort(taken)[k])::INTEGER, 1))) AS moved FROM walk WHERE i = length(a)"),
    ]


def u(text: str) -> str:
    return f"(('0x' || substr(md5({text}), 1, 8))::BIGINT / 4294967296.0::DOUBLE)"


def words(src: str, key: str, text: str, name: str = "tok"):
    return [(name, f"SELECT * FROM (SELECT {key}, unnest(regexp_split_to_array(lower({text}), '[^\\p{{L}}\\p{{N}}]+')) AS token FROM {src}) WHERE token <> ''")]


def _syl(i: str) -> str:
    return "['" + "','".join(SYLLABLES) + f"'][({i}) % 16 + 1]"


def planted_name(k: str, short: bool = False) -> str:
    g = f"(({k} * 7919 + 13) % 128)"
    s = f"(((({k} * 104729 + 7) % 509) * (({k} * 15485863 + 3) % 509)) // 509)"
    given = f"{_syl(g)} || {_syl(f'{g} // 16')} || {_syl(f'{g} * 5')}"
    given = f"substr({given}, 1, 1)" if short else given
    return f"{given} || ' ' || chr((97 + ({k} * 31 + 5) % 26)::INTEGER) || ' ' || {_syl(s)} || {_syl(f'{s} // 16')} || {_syl(f'{s} * 7')}"


#: width, clean lines, initials, earliest works, lines
SETS = {
    "cs": (8, "l_suppkey % 2 = 0", False, None, None),
    "phys": (24, "l_suppkey % 4 <> 0", True, None, None),
    "med": (8, "l_suppkey % 4 <> 0", False, 2, None),
    "econ": (8, "l_suppkey % 4 <> 0", False, None, 2),
}


def bib(kind: str):
    """cit, co (all coauthors but the owner), ti, nm, nn."""
    width, clean, short, earliest, lines = SETS[kind]
    orders = "SELECT o_orderkey, o_custkey, o_orderdate FROM orders"
    if earliest:
        orders += f" QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) <= {earliest}"
    cut = f"WHERE l_linenumber <= {lines}" if lines else ""
    return [
        ("nn", "SELECT count(*) AS n FROM customer"),
        ("ord", orders),
        ("lin", f"SELECT * FROM ord JOIN lineitem ON l_orderkey = o_orderkey CROSS JOIN nn {cut}"),
        ("cit", "SELECT o_orderkey AS citation_id, o_custkey AS collection_id, o_custkey AS owner_id, 'v' || (o_custkey % 13 + (o_custkey + o_orderkey) % 25 % 12) AS venue, year(o_orderdate)::INTEGER AS year FROM ord"),
        ("co", f"SELECT citation_id, author_id, min(l_linenumber) AS position FROM (SELECT o_orderkey AS citation_id, o_custkey, l_linenumber, CASE WHEN {clean} THEN (o_custkey + 1 + l_partkey % {width}) % n ELSE (l_partkey * 7919 + l_suppkey * 104729) % n END AS author_id FROM lin) WHERE author_id <> o_custkey GROUP BY 1, 2"),
        ("ti", "SELECT o_orderkey AS citation_id, 'w' || ((o_custkey // 5 + l_partkey % 20) % (n // 3)) AS token, count(*) AS tf FROM lin GROUP BY 1, 2"),
        ("nm", f"SELECT c_custkey AS author_id, {planted_name('c_custkey', short)} AS name FROM customer"),
    ]


def typo(word: str, seed: str) -> str:
    at = f"(floor({u(f'''concat_ws('|', 'typo', {seed})''')} * length({word}))::BIGINT + 1)"
    return f"(substr({word}, 1, {at} - 1) || translate(substr({word}, {at}, 1), 'abcdefghijklmnopqrstuvwxyz', 'bcdefghijklmnopqrstuvwxyza') || substr({word}, {at} + 1))"


def kind_of(key: str, mix: str) -> str:
    out, upto = "CASE", 0
    for k, share in ERROR_MIXES[mix]:
        upto += share
        out += f" WHEN floor({u(f'''concat_ws('|', 'kind', {key})''')} * 100) < {upto} THEN '{k}'"
    return out + " END"


def variant(name: str = "name", kind: str = "kind") -> str:
    g, m, s = (f"split_part({name}, ' ', {i})" for i in (1, 2, 3))
    return f"""CASE {kind}
      WHEN 'abbreviation' THEN substr({g}, 1, 1) || ' ' || {m} || ' ' || {s}
      WHEN 'alternation' THEN {s} || ', ' || {g} || ' ' || {m}
      WHEN 'typo_given' THEN {typo(g, name)} || ' ' || {m} || ' ' || {s}
      WHEN 'typo_last' THEN {g} || ' ' || {m} || ' ' || {typo(s, name)}
      WHEN 'contraction' THEN {g} || {m} || ' ' || {s}
      WHEN 'omission' THEN {g} || ' ' || {s}
      WHEN 'combination' THEN substr({g}, 1, 1) || ' ' || {m} || ' ' || {typo(s, name)}
      ELSE {name} END"""


def split(kind: str, mix: str = "mix2", n: int = 100):
    """x, va, qx (query, name), yy (id, name), tru, held (citation_id, id), prof (id, author_id, works)."""
    return bib(kind) + [
        ("x", f"SELECT collection_id AS x_id, count(*) AS n_works FROM cit GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT {n}"),
        ("va0", f"SELECT x_id, x_id + 10000000 AS variant_id, {kind_of('x_id::VARCHAR', mix)} AS kind, name FROM x JOIN nm ON author_id = x_id"),
        ("va", f"SELECT x_id, variant_id, kind, {variant()} AS name FROM va0"),
        ("qx", "SELECT x_id AS query, name FROM x JOIN nm ON author_id = x_id"),
        ("yy", "SELECT author_id AS id, name FROM nm UNION ALL SELECT variant_id, name FROM va"),
        ("tru", "SELECT x_id AS query, variant_id AS id FROM va"),
        ("halves", "SELECT citation_id, CASE WHEN row_number() OVER (PARTITION BY collection_id ORDER BY md5(citation_id::VARCHAR), citation_id) <= count(*) OVER (PARTITION BY collection_id) // 2 THEN collection_id + 10000000 ELSE collection_id END AS author_id FROM cit WHERE collection_id IN (SELECT x_id FROM x)"),
        ("held", "SELECT c.citation_id, coalesce(h.author_id, c.collection_id) AS id, c.venue FROM cit c LEFT JOIN halves h ON h.citation_id = c.citation_id"),
        ("prof", "SELECT id, author_id, count(*) AS works FROM co JOIN held ON co.citation_id = held.citation_id WHERE author_id <> id GROUP BY 1, 2"),
    ]


def counted(src: str, key: str, name: str, multiplicity: str = "bag"):
    tf = "1" if multiplicity == "set" else "count(*)"
    return [(name, f"SELECT {key}, token, {tf} AS tf FROM {src} GROUP BY 1, 2")]


def idf(src: str, key: str, name: str = "idf"):
    return [(name, f"SELECT token, count(DISTINCT {key}) AS df, ln((SELECT count(DISTINCT {key}) FROM {src})::DOUBLE / count(DISTINCT {key})) AS idf FROM {src} GROUP BY 1")]


def tfidf(src: str, key: str, idfs: str, name: str, scheme: str = "raw", norm: str | None = "l2"):
    local = "ln(tf + 1)" if scheme == "log" else "tf::DOUBLE"
    raw = f"SELECT s.{key}, s.token, {local} * i.idf AS w0 FROM {src} s JOIN {idfs} i ON i.token = s.token WHERE i.idf > 0"
    size = "1.0" if norm is None else f"sqrt(sum({'w0 * w0' if norm == 'l2' else 'w0'}) OVER (PARTITION BY {key}))"
    return [(name, f"SELECT {key}, token, w0 / {size} AS w FROM ({raw})")]


def name_vectors(tokenizer: str = "word"):
    """vx (query, token, w), vy (id, token, w) from qx and yy."""
    if tokenizer == "word":
        tok = words("yy", "id", "name", "ty0") + words("qx", "query", "name", "tx0")
    else:
        gram = lambda s, k, n: (n, f"SELECT {k}, substr(p, i, 3) AS token FROM (SELECT {k}, p, unnest(generate_series(1, length(p) - 2)) AS i FROM (SELECT {k}, '##' || lower(name) || '$$' AS p FROM {s}))")
        tok = [gram("yy", "id", "ty0"), gram("qx", "query", "tx0")]
    return tok + counted("ty0", "id", "ty") + counted("tx0", "query", "tx") + idf("ty", "id", "iy") + tfidf("tx", "query", "iy", "vx") + tfidf("ty", "id", "iy", "vy")


def exact(theta: float = THETA, left: str = "vx", right: str = "vy", name: str = "ex"):
    return [(name, f"SELECT query, id, sum(a.w * b.w) AS score FROM {left} a JOIN {right} b ON a.token = b.token GROUP BY 1, 2 HAVING round(sum(a.w * b.w), 9) >= {theta}")]


def sampled(s: int = S, theta: float = THETA, left: str = "vx", right: str = "vy", seed: str = "42", rounding: str = "hash", name: str = "est"):
    r = u(f"concat_ws('|', '{seed}', id::VARCHAR, r.token)") if rounding == "hash" else "0.0"
    return [
        ("mass", f"SELECT token, sum(w) AS mass FROM {right} GROUP BY 1"),
        ("smp", f"SELECT * FROM (SELECT r.id, r.token, floor(round({s} * r.w / m.mass, 9) + {r})::BIGINT AS c FROM {right} r JOIN mass m ON m.token = r.token) WHERE c > 0"),
        (name, f"SELECT query, id, sum(a.w * m.mass / {s} * c) AS est FROM {left} a JOIN mass m ON m.token = a.token JOIN smp ON smp.token = a.token GROUP BY 1, 2 HAVING round(sum(a.w * m.mass / {s} * c), 9) >= {theta}"),
    ]


def per_query(s: int = S, theta: float = THETA, seed: str = "42"):
    """s draws a query: a token by weight, then an id by weight inside the token; running sums by slices of 1/1024."""

    def bands(src: str, part: str, weight: str, name: str):
        return [
            (f"{name}0", f"SELECT *, floor({u("concat_ws('|', 'slice', item::VARCHAR)")} * 1024)::BIGINT AS slice FROM {src}"),
            (f"{name}1", f"SELECT *, coalesce(sum(own) OVER (PARTITION BY {part} ORDER BY slice ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start, sum(own) OVER (PARTITION BY {part}) AS total FROM (SELECT {part}, slice, sum({weight}) AS own FROM {name}0 GROUP BY 1, 2)"),
            (name, f"SELECT a.{part}, a.item, round((start + upto) / total, 12) AS hi, round((start + upto - {weight}) / total, 12) AS lo FROM (SELECT *, sum({weight}) OVER (PARTITION BY {part}, slice ORDER BY item ROWS UNBOUNDED PRECEDING) AS upto FROM {name}0) a JOIN {name}1 b ON a.{part} = b.{part} AND a.slice = b.slice"),
        ]

    draw = lambda n: u(f"concat_ws('|', '{seed}{n}', query::VARCHAR, r::VARCHAR)")
    return [
        ("mass", "SELECT token, sum(w) AS mass FROM vy GROUP BY 1"),
        ("pb", "SELECT query, vx.token AS item, w * mass AS m FROM vx JOIN mass ON mass.token = vx.token"),
        *bands("pb", "query", "m", "bq"),
        ("d1", f"SELECT *, {draw('a')} AS u1 FROM (SELECT DISTINCT query FROM pb), (SELECT unnest(generate_series(1, {s})) AS r)"),
        ("h1", "SELECT d1.query, r, item AS token FROM d1 JOIN bq ON bq.query = d1.query AND u1 >= lo AND u1 < hi"),
        ("ids", "SELECT token, id AS item, w FROM vy"),
        *bands("ids", "token", "w", "bt"),
        ("d2", f"SELECT *, {draw('b')} AS u2 FROM h1"),
        ("h2", "SELECT d2.query, item AS id FROM d2 JOIN bt ON bt.token = d2.token AND u2 >= lo AND u2 < hi"),
        ("pq", f"SELECT * FROM (SELECT h2.query, id, count(*) * max(tv) / {s} AS est FROM h2 JOIN (SELECT query, sum(m) AS tv FROM pb GROUP BY 1) t ON t.query = h2.query GROUP BY 1, 2) WHERE round(est, 9) >= {theta}"),
    ]


def blocks(s: int = S, theta: float = THETA, tokenizer: str = "word"):
    return name_vectors(tokenizer) + sampled(s, theta) + [("blk", "SELECT query AS x, id AS y FROM est WHERE query <> id")]


# --- measures of pairs: src of tokens (id, token, tf) -> sc (x, y, score) ----------------


def profile_tokens(shape: str = "bag", name: str = "pt"):
    if shape == "words":
        return words("(SELECT DISTINCT prof.id, nm.author_id, nm.name FROM prof JOIN nm ON nm.author_id = prof.author_id)", "id", "name", "pw") + counted("pw", "id", name)
    tf = "1" if shape == "set" else "works"
    return [(name, f"SELECT id, 'a' || author_id AS token, {tf} AS tf FROM prof")]


def jaccard(pairs: str, left: str, right: str, name: str = "sc", kind: str = "jaccard"):
    base = {"jaccard": "na.n + nb.n - s", "dice": "(na.n + nb.n) / 2.0::DOUBLE", "overlap": "least(na.n, nb.n)", "containment": "na.n"}[kind]
    return [(name, f"""SELECT p.x, p.y, coalesce(s::DOUBLE / ({base}), 0) AS score FROM {pairs} p
      LEFT JOIN (SELECT p.x, p.y, count(*) AS s FROM {pairs} p JOIN (SELECT DISTINCT id, token FROM {left}) a ON a.id = p.x JOIN (SELECT DISTINCT id, token FROM {right}) b ON b.id = p.y AND b.token = a.token GROUP BY 1, 2) j ON j.x = p.x AND j.y = p.y
      LEFT JOIN (SELECT id, count(DISTINCT token) AS n FROM {left} GROUP BY 1) na ON na.id = p.x
      LEFT JOIN (SELECT id, count(DISTINCT token) AS n FROM {right} GROUP BY 1) nb ON nb.id = p.y""")]


def dot(pairs: str, left: str, right: str, name: str = "sc"):
    return [(name, f"SELECT p.x, p.y, coalesce(sum(a.w * b.w), 0) AS score FROM {pairs} p LEFT JOIN {left} a ON a.id = p.x LEFT JOIN {right} b ON b.id = p.y AND b.token = a.token GROUP BY 1, 2")]


def cosine(pairs: str, left: str, right: str, name: str = "sc", tf: str = "tf"):
    unit = lambda t, n: (n, f"SELECT id, token, {tf}::DOUBLE / sqrt(sum({tf}::DOUBLE * {tf}) OVER (PARTITION BY id)) AS w FROM {t}")
    return [unit(left, f"{name}_ua"), unit(right, f"{name}_ub")] + dot(pairs, f"{name}_ua", f"{name}_ub", name)


def prefix(a: str, b: str) -> str:
    same = " + ".join(f"(CASE WHEN substr({a}, 1, {i}) = substr({b}, 1, {i}) AND length({a}) >= {i} AND length({b}) >= {i} THEN 1 ELSE 0 END)" for i in (1, 2, 3, 4))
    return f"({same})"


def whole_prefix(a: str, b: str) -> str:
    return f"len(list_filter(generate_series(1, least(length({a}), length({b}))), lambda i: substr({a}, 1, i) = substr({b}, 1, i)))"


def edit(metric: str, a: str, b: str) -> str:
    if metric == "levenshtein":
        return f"1 - levenshtein({a}, {b})::DOUBLE / greatest(length({a}), length({b}), 1)"
    j = f"jaro_similarity({a}, {b})"
    return j if metric == "jaro" else f"({j} + {prefix(a, b)} / 10.0::DOUBLE * (1 - {j}))"


def strings(pairs: str, left: str, right: str, metric: str, name: str = "sc"):
    s = lambda t, n: (n, f"SELECT id, string_agg(token, ' ' ORDER BY token) AS s FROM (SELECT DISTINCT id, token FROM {t}) GROUP BY 1")
    out = [s(left, f"{name}_sa"), s(right, f"{name}_sb")]
    return out + [(name, f"SELECT p.x, p.y, coalesce({edit(metric, 'a.s', 'b.s')}, 0) AS score FROM {pairs} p LEFT JOIN {name}_sa a ON a.id = p.x LEFT JOIN {name}_sb b ON b.id = p.y")]


def measure(metric: str, pairs: str = "blk", name: str = "sc"):
    """A coauthor measure of pairs of the split case."""
    if metric == "jaccard":
        return profile_tokens() + jaccard(pairs, "pt", "pt", name)
    if metric == "cosine":
        return profile_tokens() + cosine(pairs, "pt", "pt", name)
    if metric == "tfidf":
        return profile_tokens() + idf("pt", "id", "pi") + tfidf("pt", "id", "pi", "pv", "log") + dot(pairs, "pv", "pv", name)
    return profile_tokens("words", "ptw") + strings(pairs, "ptw", "ptw", metric, name)


def measure_names(metric: str, pairs: str = "blk", name: str = "sn"):
    if metric in ("jaro", "jaro_winkler", "levenshtein"):
        return [(name, f"SELECT p.x, p.y, {edit(metric, 'lower(a.name)', 'lower(b.name)')} AS score FROM {pairs} p JOIN qx a ON a.query = p.x JOIN yy b ON b.id = p.y")]
    tok = words("(SELECT query AS id, name FROM qx)", "id", "name", "na0") + words("yy", "id", "name", "nb0") + counted("na0", "id", "na1") + counted("nb0", "id", "nb1")
    if metric == "jaccard":
        return tok + jaccard(pairs, "na1", "nb1", name)
    if metric == "cosine":
        return tok + cosine(pairs, "na1", "nb1", name)
    return tok + idf("nb1", "id", "ni") + tfidf("na1", "id", "ni", "nva", "log") + tfidf("nb1", "id", "ni", "nvb", "log") + dot(pairs, "nva", "nvb", name)


EVERY = [("every", "SELECT query AS x, id AS y FROM qx, yy WHERE query <> id")]


def hybrid(metric: str, pairs: str = "blk"):
    return measure_names(metric, pairs) + measure(metric, pairs) + [("hy", "SELECT x, y, sum(score) AS score FROM (SELECT x, y, score * 0.25::DOUBLE AS score FROM sn UNION ALL SELECT x, y, score * 0.75::DOUBLE FROM sc) GROUP BY 1, 2")]


def topk(src: str, k: int) -> str:
    return f"SELECT x, y, round(score, 6) AS score, row_number() OVER (PARTITION BY x ORDER BY round(score, 9) DESC, y)::INTEGER AS rnk FROM {src} QUALIFY rnk <= {k}"


def accuracy(src: str) -> str:
    return f"""SELECT k::INTEGER AS k, count(*) FILTER (WHERE rnk <= k)::BIGINT AS matches, round(count(*) FILTER (WHERE rnk <= k)::DOUBLE / count(*), 6) AS accuracy
    FROM (SELECT unnest([1, 5, 10]) AS k), tru LEFT JOIN ({topk(src, 10)}) b ON b.x = tru.query AND b.y = tru.id GROUP BY k"""


# --- mixed collections ------------------------------------------------------------


def injected(kind: str):
    """The bibliography with one false work a collection, replacing cit, co, ti."""
    base = bib(kind)
    names = {"cit": "cit0", "co": "co0", "ti": "ti0"}
    base = [(names.get(n, n), b) for n, b in base]
    first = ("first", "SELECT owner_id, min(citation_id) AS citation_id FROM cit0 GROUP BY 1")
    return base + [
        first,
        ("cit", "SELECT * FROM cit0 UNION ALL SELECT c.citation_id + 100000000, (f.owner_id + n // 2) % n, f.owner_id, c.venue, c.year FROM first f JOIN cit0 c ON c.citation_id = f.citation_id CROSS JOIN nn"),
        ("co", "SELECT * FROM co0 UNION ALL SELECT citation_id + 100000000, author_id, position FROM co0 WHERE citation_id IN (SELECT citation_id FROM first)"),
        ("ti", "SELECT * FROM ti0 UNION ALL SELECT citation_id + 100000000, token, tf FROM ti0 WHERE citation_id IN (SELECT citation_id FROM first)"),
    ]


def vectors(multiplicity: str = "bag", share: tuple[float, float, float] = (0.5, 0.3, 0.2)):
    """cv (citation_id, field, token, tf), pf (author_id, field, token, tf, m), vx (query, token, w), vy (id, token, w)."""
    tf = "1" if multiplicity == "set" else "tf"
    ptf = "1" if multiplicity == "set" else "sum(tf)"
    tagged = f"CASE field WHEN 'coauthor' THEN 'c' WHEN 'title' THEN 't' ELSE 'v' END || ':' || token AS token, w * sqrt(CASE field WHEN 'coauthor' THEN {share[0]}::DOUBLE WHEN 'title' THEN {share[1]}::DOUBLE ELSE {share[2]}::DOUBLE END) AS w"
    unit = lambda src, k: f"SELECT {k}, field, token, w0 / sqrt(sum(w0 * w0) OVER (PARTITION BY {k}, field)) AS w FROM (SELECT s.{k}, s.field, s.token, s.tf * i.idf AS w0 FROM {src} s JOIN ix i ON i.field = s.field AND i.token = s.token WHERE i.idf > 0)"
    return [
        ("cv", f"SELECT co.citation_id, 'coauthor' AS field, 'a' || author_id AS token, 1 AS tf FROM co JOIN cit ON cit.citation_id = co.citation_id WHERE author_id <> collection_id UNION ALL SELECT citation_id, 'title', token, {tf} FROM ti UNION ALL SELECT citation_id, 'venue', venue, 1 FROM cit"),
        ("pf", f"SELECT collection_id AS author_id, field, token, {ptf} AS tf, count(*) AS m FROM cv JOIN cit ON cit.citation_id = cv.citation_id GROUP BY 1, 2, 3"),
        ("ix", "SELECT field, token, ln((SELECT count(DISTINCT author_id) FROM pf p WHERE p.field = pf.field)::DOUBLE / count(*)) AS idf FROM pf GROUP BY 1, 2"),
        ("vx", f"SELECT citation_id AS query, {tagged} FROM ({unit('cv', 'citation_id')})"),
        ("vy", f"SELECT author_id AS id, {tagged} FROM ({unit('pf', 'author_id')})"),
    ]


OWN = [("own", "SELECT cit.citation_id, cit.collection_id, coalesce(sum(a.w * b.w), 0) AS sim FROM cit LEFT JOIN vx a ON a.query = cit.citation_id LEFT JOIN vy b ON b.id = cit.collection_id AND b.token = a.token GROUP BY 1, 2")]


def own_sampled(s: int = S, theta: float = THETA):
    est = sampled(s, theta)[:2]
    return OWN + est + [
        ("oest", f"SELECT cit.citation_id, sum(a.w * m.mass / {s} * c) AS est FROM cit JOIN vx a ON a.query = cit.citation_id JOIN mass m ON m.token = a.token JOIN smp ON smp.token = a.token AND smp.id = cit.collection_id GROUP BY 1 HAVING round(sum(a.w * m.mass / {s} * c), 9) >= {theta}"),
        ("own_s", "SELECT o.citation_id, o.collection_id, CASE WHEN e.est IS NULL THEN 0 ELSE o.sim END AS sim FROM own o LEFT JOIN oest e ON e.citation_id = o.citation_id"),
    ]


def own_loo(multiplicity: str, share: tuple[float, float, float] = (0.5, 0.3, 0.2)):
    left = "CASE WHEN p.m > 1 THEN 1 ELSE 0 END" if multiplicity == "set" else "p.tf - v.tf"
    return [
        ("lb", f"SELECT v.citation_id, c.collection_id, v.field, v.tf * i.idf AS wc, p.tf * i.idf AS b, ({left}) * i.idf AS a FROM cv v JOIN cit c ON c.citation_id = v.citation_id JOIN pf p ON p.author_id = c.collection_id AND p.field = v.field AND p.token = v.token JOIN ix i ON i.field = v.field AND i.token = v.token WHERE i.idf > 0"),
        ("ln2", "SELECT p.author_id, p.field, sum((p.tf * i.idf) * (p.tf * i.idf)) AS n2 FROM pf p JOIN ix i ON i.field = p.field AND i.token = p.token WHERE i.idf > 0 GROUP BY 1, 2"),
        ("lf", "SELECT l.citation_id, l.field, sum(wc * a) AS d, sum(wc * wc) AS c2, round(max(n2) - sum(b * b - a * a), 9) AS r FROM lb l JOIN ln2 n ON n.author_id = l.collection_id AND n.field = l.field GROUP BY 1, 2"),
        ("own_l", f"SELECT c.citation_id, c.collection_id, coalesce(s.sim, 0) AS sim FROM cit c LEFT JOIN (SELECT citation_id, sum(CASE field WHEN 'coauthor' THEN {share[0]}::DOUBLE WHEN 'title' THEN {share[1]}::DOUBLE ELSE {share[2]}::DOUBLE END * CASE WHEN r > 0 AND c2 > 0 THEN d / sqrt(c2) / sqrt(r) ELSE 0 END) AS sim FROM lf GROUP BY 1) s ON s.citation_id = c.citation_id"),
    ]


def ranked(src: str):
    return [("rk", f"SELECT collection_id, citation_id, round(sim, 6) AS sim, round(row_number() OVER (PARTITION BY collection_id ORDER BY round(sim, 9), citation_id)::DOUBLE / count(*) OVER (PARTITION BY collection_id), 6) AS pct_rank FROM {src}")]


def curve(truth: str) -> str:
    return f"SELECT i / 10.0::DOUBLE AS cut, round(avg(CASE WHEN pct_rank <= round(i / 10.0::DOUBLE, 6) THEN 1.0::DOUBLE ELSE 0 END), 6) AS share FROM (SELECT unnest(generate_series(1, 10)) AS i), rk JOIN ({truth}) t ON t.citation_id = rk.citation_id GROUP BY i"


def best(src: str, score: str = "score", name: str = "lab"):
    return [(name, f"SELECT query, id AS label, round({score}, 9) AS score FROM {src} QUALIFY row_number() OVER (PARTITION BY query ORDER BY round({score}, 9) DESC, id) = 1")]


def homonym_groups(key: str):
    return [("keyed", f"SELECT author_id, name, {key} AS key FROM nm"), ("grp", "SELECT key, count(*) OVER (PARTITION BY key) AS size, author_id, row_number() OVER (PARTITION BY key ORDER BY author_id) AS nth FROM keyed QUALIFY size > 1")]


FULL = "split_part(lower(name), ' ', 1) || ' ' || split_part(lower(name), ' ', -1)"
COARSE = "regexp_extract(name, '^([^aeiou]*[aeiou])', 1) || ' ' || split_part(name, ' ', -1)"


def merged(kind: str, least: int, most: int, key: str):
    base = [({"cit": "cit0", "co": "co0", "ti": "ti0"}.get(n, n), b) for n, b in bib(kind)]
    return base + homonym_groups(key) + [
        ("moved", f"SELECT author_id, first_value(author_id) OVER (PARTITION BY key ORDER BY author_id) AS head FROM grp WHERE size BETWEEN {least} AND {most}"),
        ("cit", "SELECT c.citation_id, m.head AS collection_id, c.owner_id, c.venue, c.year FROM cit0 c JOIN moved m ON m.author_id = c.owner_id"),
        ("co", "SELECT * FROM co0 WHERE citation_id IN (SELECT citation_id FROM cit)"),
        ("ti", "SELECT * FROM ti0 WHERE citation_id IN (SELECT citation_id FROM cit)"),
        ("major", "SELECT collection_id, owner_id AS main FROM (SELECT collection_id, owner_id, count(*) AS n FROM cit GROUP BY 1, 2) QUALIFY row_number() OVER (PARTITION BY collection_id ORDER BY n DESC, owner_id) = 1"),
        ("minor", "SELECT c.citation_id, c.collection_id FROM cit c JOIN major m ON m.collection_id = c.collection_id WHERE owner_id <> main"),
    ]


STOP = ", ".join(f"'{w}'" for w in STOPWORDS)


def _counts(citations: str, others: str, titles: str, authors: str) -> str:
    """Rows of each part of a view: works, authorship (owners besides the others), title words, names."""
    return f"SELECT 'citations' AS part, count(*) AS n FROM ({citations}) UNION ALL SELECT 'authorship', (SELECT count(*) FROM ({citations})) + count(*) FROM ({others}) UNION ALL SELECT 'titles', count(*) FROM ({titles}) UNION ALL SELECT 'authors', count(*) FROM ({authors})"


def _tokens(src: str, key: str, text: str) -> str:
    return f"SELECT DISTINCT {key}, token FROM (SELECT {key}, unnest(regexp_split_to_array(lower({text}), '[^\\p{{L}}\\p{{N}}]+')) AS token FROM {src}) WHERE token <> ''"


RARE = f"SELECT t.doc_id, t.token FROM ({_tokens('documents', 'doc_id', 'text')}) t JOIN (SELECT token FROM ({_tokens('documents', 'doc_id', 'text')}) GROUP BY 1 HAVING count(*) <= 20) r ON r.token = t.token"
NAMED_LINES = "(SELECT l_orderkey, l_suppkey, p_name, p_name || ' ' || p_type AS title FROM lineitem JOIN part ON p_partkey = l_partkey)"
LINKS = "SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS link FROM pages"
TURNS = "(SELECT conv_id * 1000 + turn AS key, conv_id, text, array_to_string(string_split(text, ' ')[1:8], ' ') AS head FROM conversations)"
#: Rows of every part of the given tables' views.
VIEWS = {
    "order_bib": _counts("SELECT o_orderkey FROM orders", "SELECT DISTINCT l_orderkey, l_suppkey FROM lineitem", _tokens(NAMED_LINES, "l_orderkey", "p_name"), "SELECT c_custkey FROM customer UNION ALL SELECT s_suppkey FROM supplier"),
    "supplier_bib": _counts("SELECT DISTINCT l_orderkey, l_suppkey FROM lineitem JOIN part ON p_partkey = l_partkey", "SELECT DISTINCT a.l_orderkey, a.l_suppkey, b.l_suppkey AS other FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_suppkey <> b.l_suppkey", _tokens(NAMED_LINES, "l_orderkey, l_suppkey", "title"), "SELECT s_suppkey FROM supplier"),
    "document_bib": _counts("SELECT doc_id FROM documents", RARE, _tokens("documents", "doc_id", "string_split(text, chr(10))[1]"), f"SELECT concat_ws('/', source, lang) AS name FROM documents UNION SELECT token FROM ({RARE})"),
    "page_bib": _counts("SELECT page_id FROM pages", LINKS, _tokens("(SELECT page_id, trim(regexp_extract(html, '(?is)<title>(.*?)</title>', 1)) AS title FROM pages)", "page_id", "title"), f"SELECT regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS name FROM pages UNION SELECT link FROM ({LINKS})"),
    "conversation_bib": _counts("SELECT conv_id FROM conversations", _tokens(TURNS, "key", "text"), _tokens(TURNS, "key", "head"), f"SELECT conv_id::VARCHAR AS name FROM conversations UNION SELECT token FROM ({_tokens(TURNS, 'key', 'text')})"),
    "event_bib": _counts("SELECT event_id FROM events", "SELECT event_id FROM events", _tokens("events", "event_id", "event_type"), "SELECT user_id::VARCHAR AS name FROM events UNION SELECT props->>'$.k' FROM events"),
}
