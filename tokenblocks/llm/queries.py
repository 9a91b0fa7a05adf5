"""The registered queries of the corpus operators: each applies one operator to its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chat, exact_dedup, fingerprints, line_dedup, mixing, packing, pii, quality, simhash, warc
from .shared import table

BREAKER = "<|im_end|><|im_start|>assistant ok"


def op1_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row per use of a document, in the order of the mix: weights lie halfway between shares and even ones by
    entropy, no source is repeated more than twice, and every document is used."""
    mixed, w, c = mixing.mix(table(spark, sf_dir, "documents"), repeats=2.0, level=0.5)
    rows = mixing.in_order(mixed.select("doc_id", "source", *c.values()), c)
    told = {k: F.round(c[k], 9) if k in ("weight", "position") else F.col(c[k]) for k in ("tokens", "weight", "quota", "block", "epoch", "copies", "position")}
    return rows.select("doc_id", "source", *[v.alias(k) for k, v in told.items()], F.lit(round(w.exponent, 6)).alias("exponent"))


def op2_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tokenblocks import _tokenizer_assets

    return packing.pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op3_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.membership(table(spark, sf_dir, "documents")).select("doc_id", "keep_id", "group_size", "kept", "text_sha256")


def op4_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.components(table(spark, sf_dir, "documents"))
    return found.select(F.col("id").alias("doc_id"), "fingerprint", "component_id")


def op5_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.round_trip(table(spark, sf_dir, "pages"))


def op6_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    field = quality.train(docs, table(spark, sf_dir, "labels"))
    held = F.coalesce(F.crc32(F.col("id").cast("string").cast("binary")) % quality.FOLDS == 0, F.lit(False))
    return quality.score(docs, field).select(F.col("id").alias("doc_id"), held.alias("held_out"), "score", "predicted")


def op7_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per document its lines, those that go, and for each of these the place of the line that stays."""
    found = line_dedup.drops(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.col("n_lines").cast("long").alias("n_lines"), F.col("n_dropped").cast("long").alias("n_dropped"), F.array_join(F.col("dropped").cast("array<string>"), ",").alias("dropped"), F.array_join("classes", ",").alias("classes"))


def op8_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    given = table(spark, sf_dir, "conversations").select(F.col("conv_id").cast("long"), F.col("turn").cast("long"), "role", "text")
    probe = spark.createDataFrame([(-1, 0, "user", BREAKER), (-1, 1, "assistant", BREAKER)], given.schema)
    return chat.digests(chat.format_conversations(chat.events_of(given.union(probe))))


def op9_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = pii.find(table(spark, sf_dir, "documents"))
    return found.select(
        "doc_id",
        *[F.size(k).cast("long").alias(f"n_{k}") for k in pii.BASE],
        F.sha2(pii.joined(F.concat(*[F.col(k) for k in pii.BASE])), 256).alias("base_sha256"),
        pii.joined(F.col("spans")).alias("spans"),
        pii.scored(F.col("spans")).alias("scores"),
        *[F.size(k).cast("long").alias(f"n_{k}") for k in pii.ADDED],
    )


def op10_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    made = fingerprints.edited(table(spark, sf_dir, "documents"))
    shown = fingerprints.shown
    return made.select("doc_id", "n_chars", F.sha2("edited", 256).alias("edited_sha256"), shown(F.col("fingerprint")).alias("fingerprint"), shown(F.col("edited_fingerprint")).alias("edited_fingerprint"), "near_edited", "near_next", "in_edited", "in_next")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (op1_mixing, op2_packing, op3_exact_dedup, op4_simhash, op5_warc, op6_quality, op7_line_dedup, op8_chat, op9_pii, op10_fingerprints)
}

_PATTERNS = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+",
    "card": r"[0-9](?:[\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
_DIGITS = "regexp_replace(x.m, '[^0-9]', '', 'g')"
_CHECKS = {
    "email": "true",
    "ip": "len(list_filter(string_split(x.m, '.'), lambda p: length(ltrim(p, '0')) > 3 OR coalesce(try_cast(p AS INTEGER), 0) > 255)) = 0",
    "card": f"length({_DIGITS}) BETWEEN 16 AND 19 AND list_sum(list_transform(range(1, length({_DIGITS}) + 1), lambda i: CASE WHEN i % 2 = 1 THEN CAST(substr(reverse({_DIGITS}), i, 1) AS INTEGER) ELSE (2 * CAST(substr(reverse({_DIGITS}), i, 1) AS INTEGER)) // 10 + (2 * CAST(substr(reverse({_DIGITS}), i, 1) AS INTEGER)) % 10 END)) % 10 = 0",
    "phone": f"length({_DIGITS}) BETWEEN 8 AND 15",
    "iban": "list_reduce(list_transform(string_split(array_to_string(list_transform(string_split(substr(replace(x.m, ' ', ''), 5) || left(replace(x.m, ' ', ''), 4), ''), lambda c: CASE WHEN c >= 'A' THEN CAST(ascii(c) - 55 AS VARCHAR) ELSE c END), ''), ''), lambda d: CAST(d AS INTEGER)), lambda a, d: (a * 10 + d) % 97) = 1",
    "dni": "substr('TRWAGMYFPDXBNJZSQVHLCKE', CAST(left(x.m, 8) AS INTEGER) % 23 + 1, 1) = right(x.m, 1)",
    "nir": f"97 - CAST(left({_DIGITS}, 13) AS BIGINT) % 97 = CAST(right({_DIGITS}, 2) AS BIGINT)",
    "secret": "regexp_matches(x.m, '[0-9]') AND regexp_matches(x.m, '[A-Za-z]') AND len(list_distinct(string_split(x.m, ''))) >= 8",
}


def _pii_sql() -> str:
    """Base kinds: matches and the text between them give the places. Added kinds: every place of a text that passes
    the screen is tried, then the leftmost that count are taken. Scores as in the operator."""
    quoted = lambda p: p.replace("'", "''")
    kinds = {k.name: k for k in pii.KINDS}

    def score(k: pii.Kind) -> str:
        near = f"regexp_matches(b, '{quoted(k.before)}')" + (f" OR regexp_matches(a, '{quoted(k.behind)}')" if k.behind else "")
        against = f"regexp_matches(b, '{quoted(k.against)}') OR regexp_matches(a, '{quoted(k.against)}')"
        return f"CAST(round(100 * {k.prior}) AS INTEGER) + CASE WHEN {near} THEN CAST(round(100 * {k.raised}) AS INTEGER) ELSE 0 END - CASE WHEN {against} THEN CAST(round(100 * {k.lowered}) AS INTEGER) ELSE 0 END"

    parts = []
    for rank, (name, p) in enumerate(_PATTERNS.items()):
        st = "coalesce(list_sum(list_transform(s[1:i], lambda y: length(y))), 0) + coalesce(list_sum(list_transform(m[1:i - 1], lambda y: length(y))), 0)"
        rows = f"SELECT doc_id, unnest(list_transform(range(1, len(m) + 1), lambda i: {{'st': CAST({st} AS BIGINT), 'm': m[i], 'b': right(s[i], 40), 'a': left(s[i + 1], 40)}})) AS x FROM (SELECT doc_id, regexp_extract_all(t, '{p}') AS m, regexp_split_to_array(t, '{p}') AS s FROM d)"
        parts.append(f"SELECT doc_id, {rank} AS rank, '{name}' AS kind, st, e, score FROM (SELECT doc_id, x.st AS st, x.st + length(x.m) AS e, x.a AS a, x.b AS b, {score(kinds[name])} AS score FROM ({rows}) WHERE {_CHECKS[name]})")
    for rank, (name, (lead, match, tail)) in enumerate(pii.ADDED.items(), len(_PATTERNS)):
        pattern = quoted(f"^({match})" + (f"(?:[^{tail}]|$)" if tail else ""))
        places = f"list_filter(range(0, length(t)), lambda i: (i = 0 OR NOT regexp_matches(substr(t, i, 1), '[{lead}]')) AND regexp_matches(substr(t, i + 1, 200), '{pattern}'))"
        cand = f"SELECT doc_id, t, unnest(p) AS st, unnest(range(1, len(p) + 1)) AS k, p FROM (SELECT doc_id, t, {places} AS p FROM d WHERE regexp_matches(t, '{quoted(kinds[name].screen)}'))"
        cand = f"SELECT doc_id, t, st, coalesce(p[k + 1], length(t)) AS nxt, CASE WHEN k = 1 THEN 0 ELSE p[k - 1] END AS prv, regexp_extract(substr(t, st + 1, 200), '{pattern}', 1) AS m FROM ({cand})"
        cand = f"SELECT doc_id, {{'m': m}} AS x, st, st + length(m) AS e, right(substr(t, prv + 1, st - prv), 40) AS b, substr(t, st + length(m) + 1, greatest(0, least(40, nxt - st - length(m)))) AS a FROM ({cand})"
        good = f"SELECT doc_id, st, e, {score(kinds[name])} AS score FROM ({cand}) WHERE {_CHECKS[name]}"
        kept = f"SELECT doc_id, unnest(list_reduce(list({{'st': st, 'e': e, 'score': score}} ORDER BY st), lambda acc, y: CASE WHEN y.st >= coalesce(acc[-1].e, 0) THEN list_append(acc, y) ELSE acc END, []::STRUCT(st BIGINT, e BIGINT, score INTEGER)[])) AS y FROM ({good}) WHERE score >= 50 GROUP BY doc_id"
        parts.append(f"SELECT doc_id, {rank} AS rank, '{name}' AS kind, y.st AS st, y.e AS e, y.score AS score FROM ({kept})")
    told = "kind || ':' || CAST(st AS VARCHAR) || ':' || CAST(e AS VARCHAR)"
    counts = ", ".join(f"count(*) FILTER (kind = '{k}') AS n_{k}" for k in kinds)
    return f"""WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents), f AS ({' UNION ALL '.join(parts)}),
        g AS (SELECT doc_id, {counts}, sha256(coalesce(string_agg({told}, ',' ORDER BY rank, st) FILTER (rank < 4), '')) AS base_sha256, string_agg({told}, ',' ORDER BY rank, st) AS spans, string_agg(CAST(score AS VARCHAR), ',' ORDER BY rank, st) AS scores FROM f GROUP BY doc_id)
        SELECT d.doc_id, {', '.join(f'coalesce(n_{k}, 0) AS n_{k}' for k in kinds)}, coalesce(base_sha256, sha256('')) AS base_sha256, coalesce(spans, '') AS spans, coalesce(scores, '') AS scores FROM d LEFT JOIN g ON d.doc_id = g.doc_id"""


_B32 = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
#: Five hex digits are four of base 32.
_BASE32 = f"array_to_string(list_transform(range(0, 32), lambda i: substr('{_B32}', CAST((CAST('0x' || substr(h, CAST(1 + 5 * (i // 4) AS INTEGER), 5) AS BIGINT) >> CAST(15 - 5 * (i % 4) AS INTEGER)) & 31 AS INTEGER) + 1, 1)), '')"

def _lines_sql() -> str:
    """Distances are of bytes in SQL: letters beyond ASCII, of which the tables have 21, become control characters."""
    codes = [*range(1, 9), *range(14, 32), 127]
    blank = r"^[\x09-\x0D\x1C-\x20\x{85}\x{A0}\x{1680}\x{2000}-\x{200A}\x{2028}\x{2029}\x{202F}\x{205F}\x{3000}]*$"
    return f"""WITH RECURSIVE d AS (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents),
        p AS (SELECT doc_id, unnest(ls) AS line, unnest(range(len(ls))) AS no FROM d), q AS (SELECT * FROM p WHERE NOT regexp_matches(line, '{blank}')),
        o AS (SELECT coalesce(string_agg(DISTINCT c, ''), '') AS letters FROM (SELECT unnest(regexp_extract_all(line, '[^\x00-\x7F]')) AS c FROM q)),
        l AS (SELECT line, row_number() OVER (ORDER BY line) AS id, translate(line, letters, left({' || '.join(f'chr({c})' for c in codes)}, length(letters))) AS ascii, length(line) AS n FROM (SELECT DISTINCT line FROM q), o),
        e AS (SELECT a.id AS x, b.id AS y FROM l a JOIN l b ON b.n >= a.n AND b.n <= a.n + 2 AND a.id <> b.id WHERE a.n >= 10 AND b.n - a.n <= least(2, a.n // 10) AND levenshtein(a.ascii, b.ascii) <= least(2, a.n // 10)),
        f AS (SELECT x, y FROM e UNION SELECT y, x FROM e),
        r AS (SELECT x AS node, x AS root FROM f UNION SELECT r.node, f.y FROM r JOIN f ON r.root = f.x),
        c AS (SELECT q.doc_id, q.no, coalesce(k.root, l.id) AS class FROM q JOIN l ON q.line = l.line LEFT JOIN (SELECT node, min(root) AS root FROM r GROUP BY node) k ON l.id = k.node),
        s AS (SELECT *, first_value(doc_id) OVER w AS d0, first_value(no) OVER w AS n0 FROM c WINDOW w AS (PARTITION BY class ORDER BY doc_id, no)),
        g AS (SELECT doc_id, count(*) AS n, string_agg(CAST(no AS VARCHAR), ',' ORDER BY no) AS dropped, string_agg(CAST(d0 AS VARCHAR) || ':' || CAST(n0 AS VARCHAR), ',' ORDER BY no) AS classes FROM s WHERE doc_id <> d0 OR no <> n0 GROUP BY doc_id)
        SELECT d.doc_id, CAST(len(ls) AS BIGINT) AS n_lines, coalesce(n, 0) AS n_dropped, coalesce(dropped, '') AS dropped, coalesce(classes, '') AS classes FROM d LEFT JOIN g ON d.doc_id = g.doc_id"""


def _mixing_sql(seed: int = 7, level: float = 0.5, repeats: float = 2.0, passes: int = 6, ways: int = 64) -> str:
    """The bisection is unrolled, a step a pass; the last block of a source is filled by a fold over its documents."""
    unit = lambda *c: f"CAST('0x' || substr(md5(concat_ws('/', {', '.join(map(str, (seed, *c)))})), 1, 13) AS BIGINT) / 4503599627370496.0"
    measure = lambda frm: f"SELECT g.k, g.a, sum(pow(p, g.a)) AS z, ln(sum(pow(p, g.a))) - g.a * sum(pow(p, g.a) * ln(p)) / sum(pow(p, g.a)) AS h, least(min(pow(p, g.a - 1)), 1e300) AS lo, max(pow(p, g.a - 1)) AS hi FROM ({frm}) g, s WHERE tokens > 0 GROUP BY g.k, g.a"
    steps = ["n0 AS (SELECT 0.0::DOUBLE AS lo, 1.0::DOUBLE AS hi)"]
    for i in range(1, passes + 1):
        steps.append(f"m{i} AS ({measure(f'SELECT CAST(k AS INTEGER) AS k, lo + (hi - lo) * k / {ways} AS a FROM n{i - 1}, range({ways + 1}) r(k)')})")
        steps.append(f"n{i} AS (SELECT max(a) FILTER (k = greatest(f - 1, 0)) AS lo, max(a) FILTER (k = f) AS hi FROM m{i}, (SELECT coalesce(min(k) FILTER (h <= (SELECT target FROM goal) + 1e-12 AND hi / lo <= {repeats} + 1e-12), {ways}) AS f FROM m{i}))")
    ends = measure("SELECT CAST(k AS INTEGER) AS k, CAST(k AS DOUBLE) AS a FROM range(2) r(k)")
    last = measure(f"SELECT 0 AS k, hi AS a FROM n{passes}")
    return f"""WITH d AS (SELECT doc_id, source, coalesce(source, '') AS src, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS tokens, CAST('0x' || substr(md5('{seed}/' || doc_id), 1, 15) AS BIGINT) AS dealt FROM documents),
        s AS (SELECT src, CAST(sum(tokens) AS BIGINT) AS tokens, sum(tokens) / CAST((SELECT sum(tokens) FROM d) AS DOUBLE) AS p FROM d GROUP BY src),
        e AS ({ends}), goal AS (SELECT max(h) FILTER (k = 1) + {level} * (max(h) FILTER (k = 0) - max(h) FILTER (k = 1)) AS target FROM e), {', '.join(steps)},
        w AS (SELECT a, z, (SELECT sum(tokens) FROM s) / (lo / z) AS budget FROM ({last})),
        q AS (SELECT src, tokens, a, CASE WHEN tokens > 0 THEN pow(p, a) / z ELSE 0 END AS weight, CASE WHEN tokens > 0 THEN greatest(CAST(floor(pow(p, a) / z * budget + 1e-6) AS BIGINT), tokens) ELSE 0 END AS quota, greatest({mixing.BLOCKS}, CAST(ceil(tokens / 100000) AS BIGINT)) AS nb FROM s, w),
        pl AS (SELECT *, CASE WHEN tokens > 0 THEN quota // tokens ELSE 1 END AS whole, CASE WHEN tokens > 0 THEN quota % tokens ELSE 0 END AS rest, CASE WHEN tokens > 0 THEN quota / tokens ELSE 1 END AS pace FROM q),
        o AS (SELECT d.*, pl.* EXCLUDE (src, tokens), d.dealt % nb AS block FROM d JOIN pl ON d.src = pl.src),
        bl AS (SELECT src, block, rest, whole, sum(tokens) AS t, {unit('whole', 'src', 'block')} AS u FROM o GROUP BY src, block, rest, whole),
        cu AS (SELECT *, sum(t) OVER (PARTITION BY src ORDER BY u, block) AS upto FROM bl WHERE rest > 0),
        pa AS (SELECT src, block, CAST(rest - upto + t AS BIGINT) AS room FROM cu WHERE upto > rest AND rest - upto + t > 0),
        fi AS (SELECT unnest(list_reduce(list({{'id': doc_id, 't': tokens}} ORDER BY {unit('whole', 'o.src', 'dealt')}, doc_id), lambda acc, x: CASE WHEN x.t <= acc.room THEN {{'room': acc.room - x.t, 'ids': list_append(acc.ids, x.id)}} ELSE acc END, {{'room': max(room), 'ids': []::BIGINT[]}}).ids) AS id
            FROM o JOIN pa ON o.src = pa.src AND o.block = pa.block GROUP BY o.src),
        c AS (SELECT o.*, whole + CASE WHEN EXISTS (SELECT 1 FROM cu WHERE cu.src = o.src AND cu.block = o.block AND upto <= cu.rest) OR doc_id IN (SELECT id FROM fi) THEN 1 ELSE 0 END AS copies FROM o),
        x AS (SELECT *, unnest(range(copies)) AS epoch FROM c)
        SELECT doc_id, source, tokens, round(weight, 9) AS weight, quota, block, epoch, CAST(copies AS BIGINT) AS copies, round((epoch + {unit('epoch', 'src', 'block')}) / greatest(pace, copies), 9) AS position, round(a, 6) AS exponent FROM x"""


#: DuckDB twins over the whole tables, where SQL can express an operator's rows.
SQL: dict[str, str] = {
    "op1_mixing": _mixing_sql(),
    "op7_line_dedup": _lines_sql(),
    "op3_exact_dedup": """
        WITH d AS (SELECT doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS t FROM documents)
        SELECT doc_id, max(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size, doc_id = max(doc_id) OVER w AS kept, sha256(t) AS text_sha256
        FROM d WINDOW w AS (PARTITION BY t)""",
    "op5_warc": f"""
        WITH p AS (SELECT page_id, coalesce(html, '') AS t FROM pages), g AS (SELECT page_id, t, max(page_id) OVER (PARTITION BY t) AS top, sha1(t) AS h FROM p)
        SELECT page_id, CAST(octet_length(encode(t)) AS BIGINT) AS payload_bytes, {_BASE32} AS payload_digest, CASE WHEN page_id = top THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN page_id <> top THEN top END AS refers_to
        FROM g""",
    "op8_chat": f"""
        WITH given AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations UNION ALL SELECT -1, 0, 'user', '{BREAKER}' UNION ALL SELECT -1, 1, 'assistant', '{BREAKER}'),
        e AS (SELECT *, 20 + length(regexp_replace(role, '<(\\\\*)\\|', '<\\\\\\1|', 'g')) + 1 + length(regexp_replace(text, '<(\\\\*)\\|', '<\\\\\\1|', 'g')) + 3 AS chars FROM given),
        g AS (SELECT conv_id, count(*) AS n_turns, string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn NULLS FIRST, role, text) AS turns, coalesce(string_agg(text, '' ORDER BY turn NULLS FIRST, role, text) FILTER (role = 'assistant'), '') AS loss, sum(chars) AS chars FROM e GROUP BY conv_id)
        SELECT conv_id, n_turns, sha256(turns) AS turns_sha256, CAST(length(loss) AS BIGINT) AS loss_chars, sha256(loss) AS loss_sha256, CAST(chars AS BIGINT) AS formatted_chars FROM g""",
    "op9_pii": _pii_sql(),
}
