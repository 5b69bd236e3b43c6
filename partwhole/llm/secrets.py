"""Secret scan in SQL functions only: fixed patterns, then sliding-window entropy.

Spark has no function that gives the places of matches, so a text is cut at its
matches: the lengths of what lies between and of the matches themselves add up
to code-point offsets. All of it stays in one scan without a shuffle, and texts
without a match pay for one regular-expression test per kind.

The entropy part takes runs of 20 or more key characters that hold a letter and a
digit, and slides a window over them. Adding and leaving characters change a
count per character of the run's class and, through it, the running sum of
``c * log2(c)``, from which the entropy of each window follows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import id_text

#: The patterns of the base kinds. Group 1 of the first is the value.
ASSIGN = r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{16,}"
HEX = r"[0-9a-f]{24,}"
KINDS = ("assign", "access", "hex", "entropy")

CANDIDATE = r"[A-Za-z0-9+/_=-]{20,}"
WINDOW = 20
#: Character classes, narrowest first: pattern, alphabet, least entropy of a window in bits.
CLASSES = (
    (r"^[0-9a-f]+$|^[0-9A-F]+$", "0123456789abcdefABCDEF", 2.9),
    (r"^[A-Za-z0-9]+$", "0123456789abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ", 3.6),
    (r"", "0123456789abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ+/_=-", 3.6),
)
#: Runs that hold one of these are no secrets: ids in the 8-4-4-4-12 form, placeholders, plain sequences.
ALLOWED = r"[0-9a-fA-F]{8}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{12}|(?i:example|placeholder|changeme)|0123456789|(?i:abcdefghij)"

SPANS = "array<struct<s:int,k:int,e:int,m:string,v:string>>"


def quoted(text: str) -> str:
    return "r'" + text.replace("'", r"\x27") + "'"


def places(text: str, pattern: str, kind: int, group: int = 0) -> str:
    """SQL for the matches of ``pattern`` in column ``text``: start, kind, end, match, group."""
    p = quoted(pattern)
    return f"""(CASE WHEN {text} RLIKE {p} THEN aggregate(
        zip_with(split({text}, {p}, -1), arrays_zip(regexp_extract_all({text}, {p}, 0), regexp_extract_all({text}, {p}, {group})), (p, y) -> named_struct('p', p, 'm', y.`0`, 'v', y.`1`)),
        named_struct('at', 0, 'found', CAST(array() AS {SPANS})),
        (acc, x) -> CASE WHEN x.m IS NULL THEN acc ELSE named_struct(
            'at', acc.at + char_length(x.p) + char_length(x.m),
            'found', CAST(concat(acc.found, array(named_struct('s', acc.at + char_length(x.p), 'k', {kind}, 'e', acc.at + char_length(x.p) + char_length(x.m), 'm', x.m, 'v', x.v))) AS {SPANS})) END,
        acc -> acc.found) ELSE CAST(array() AS {SPANS}) END)"""


def entropy_of(run: str, alphabet: str, window: int) -> str:
    """SQL for the largest entropy of any window over the string ``run``, by counts that move with the window."""
    at = lambda i: f"instr('{alphabet}', substring({run}, {i}, 1))"
    weight = lambda c: f"CASE WHEN {c} > 1 THEN {c} * log2({c}) ELSE 0D END"
    moved = "transform(acc.counts, (c, j) -> c + CAST(j + 1 = {at} AS int) * {by})"
    came, went = at("i"), at(f"i - {window}")
    plus = f"acc.total + ({weight('(element_at(acc.counts, ' + came + ') + 1)')}) - ({weight('element_at(acc.counts, ' + came + ')')})"
    add = f"named_struct('counts', {moved.format(at=came, by=1)}, 'total', {plus}, 'best', acc.best)"
    minus = f"acc.total + ({weight('(element_at(acc.counts, ' + went + ') - 1)')}) - ({weight('element_at(acc.counts, ' + went + ')')})"
    leave = f"named_struct('counts', {moved.format(at=went, by=-1)}, 'total', {minus}, 'best', acc.best)"
    bits = f"log2({window}D) - acc.total / {window}"
    rank = f"named_struct('counts', acc.counts, 'total', acc.total, 'best', greatest(acc.best, {bits}))"
    steps = f"""flatten(transform(sequence(1, char_length({run})), i -> filter(array(
        named_struct('i', i, 'what', 0), named_struct('i', i, 'what', 1), named_struct('i', i, 'what', 2)),
        s -> CASE s.what WHEN 0 THEN i > {window} WHEN 1 THEN true ELSE i >= {window} END)))"""
    step = f"CASE s.what WHEN 0 THEN {leave} WHEN 1 THEN {add} ELSE {rank} END".replace("substring(" + run + ", i", "substring(" + run + ", s.i")
    start = f"named_struct('counts', array_repeat(0, {len(alphabet)}), 'total', 0D, 'best', 0D)"
    return f"aggregate({steps}, {start}, (acc, s) -> {step}, acc -> round(acc.best, 9))"


def high_entropy(run: str, window: int = WINDOW) -> str:
    """SQL: is ``run`` over the threshold of its class, and not allowed?"""
    held = " ".join((f"WHEN {run} RLIKE {quoted(p)} THEN " if p else "ELSE ") + f"{entropy_of(run, a, window)} >= {least}D" for p, a, least in CLASSES)
    return f"{run} RLIKE '[0-9]' AND {run} RLIKE '[A-Za-z]' AND NOT {run} RLIKE {quoted(ALLOWED)} AND CASE {held} END"


def listed(spans: str) -> Column:
    names = ", ".join(f"'{k}'" for k in KINDS)
    return F.expr(f"array_join(transform(array_sort({spans}), x -> concat_ws(':', element_at(array({names}), x.k + 1), x.s, x.e)), ',')")


def secrets(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_assign, n_access, n_hex, n_entropy, base_sha256, spans``, one row per input row.

    Offsets are code points, ends exclusive. High-entropy runs that touch a base
    span add nothing and are left out. Null and empty texts have no spans (the
    digest is that of the empty string); null ids stay null; repeated rows each
    return a row; an empty table returns none.
    """
    t = id_text(docs, id_col, text_col).select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    found = t.select(
        "doc_id",
        F.expr(f"filter({places('text', ASSIGN, 0, 1)}, x -> char_length(x.v) >= 6)").alias("assign"),
        F.expr(places("text", ACCESS, 1)).alias("access"),
        F.expr(places("text", HEX, 2)).alias("hex"),
        F.expr(places("text", CANDIDATE, 3)).alias("runs"),
    )
    base = found.select("doc_id", "assign", "access", "hex", "runs", F.concat("assign", "access", "hex").alias("base"))
    free = "NOT exists(base, b -> b.s < x.e AND x.s < b.e)"
    more = base.withColumn("entropy", F.expr(f"filter(runs, x -> {free} AND {high_entropy('x.m')})"))
    return more.select(
        "doc_id",
        *[F.size(k).cast("long").alias(f"n_{k}") for k in KINDS],
        F.sha2(listed("base"), 256).alias("base_sha256"),
        listed("concat(base, entropy)").alias("spans"),
    )


def duck_places(pattern: str, kind: int, group: int = 0) -> str:
    p = "'" + pattern.replace("'", "''") + "'"
    return f"""SELECT doc_id, row, {kind} AS k,
        CAST(coalesce(list_sum(list_transform(p[1:i], lambda x: length(x))), 0) + coalesce(list_sum(list_transform(m[1:i - 1], lambda x: length(x))), 0) AS BIGINT) AS s, m[i] AS m, v[i] AS v
        FROM (SELECT doc_id, row, regexp_split_to_array(text, {p}) AS p, regexp_extract_all(text, {p}, 0) AS m, regexp_extract_all(text, {p}, {group}) AS v FROM t WHERE regexp_matches(text, {p})), unnest(range(1, len(m) + 1)) AS u(i)"""


def oracle() -> str:
    """DuckDB SQL for the rows of :func:`secrets`: entropy is counted afresh for every window."""
    lit = lambda x: "'" + x.replace("'", "''") + "'"
    least = " ".join((f"WHEN regexp_matches(m, {lit(p)}) THEN " if p else "ELSE ") + str(b) for p, _, b in CLASSES)
    names = " ".join(f"WHEN {i} THEN '{k}'" for i, k in enumerate(KINDS))
    text = f"string_agg(CASE k {names} END || ':' || s || ':' || s + length(m), ',' ORDER BY s, k)"
    return f"""WITH t AS (SELECT doc_id, row_number() OVER () AS row, coalesce(text, '') AS text FROM documents),
    base AS (SELECT * FROM ({duck_places(ASSIGN, 0, 1)}) WHERE length(v) >= 6
        UNION ALL {duck_places(ACCESS, 1)} UNION ALL {duck_places(HEX, 2)}),
    runs AS (SELECT r.*, row_number() OVER () AS run FROM ({duck_places(CANDIDATE, 3)}) r
        WHERE regexp_matches(m, '[0-9]') AND regexp_matches(m, '[A-Za-z]') AND NOT regexp_matches(m, {lit(ALLOWED)})
        AND NOT EXISTS (SELECT 1 FROM base b WHERE b.row = r.row AND b.s < r.s + length(r.m) AND r.s < b.s + length(b.m))),
    parts AS (SELECT run, pos, c, count(*) AS n FROM (SELECT run, pos, substring(m, CAST(pos + j AS BIGINT), 1) AS c
        FROM runs, unnest(range(1, length(m) - {WINDOW} + 2)) AS w(pos), unnest(range({WINDOW})) AS o(j)) GROUP BY run, pos, c),
    best AS (SELECT run, max(h) AS h FROM (SELECT run, pos, -sum(n / {WINDOW}.0 * log2(n / {WINDOW}.0)) AS h FROM parts GROUP BY run, pos) GROUP BY run),
    more AS (SELECT doc_id, row, k, s, m, v FROM runs JOIN best USING (run) WHERE round(h, 9) >= CASE {least} END),
    spans AS (SELECT * FROM base UNION ALL SELECT * FROM more),
    per_row AS (SELECT row, {text} FILTER (k < 3) AS b, {text} AS a, {", ".join(f"count(*) FILTER (k = {i}) AS n_{k}" for i, k in enumerate(KINDS))} FROM spans GROUP BY row)
    SELECT doc_id, {", ".join(f"CAST(coalesce(n_{k}, 0) AS BIGINT) AS n_{k}" for k in KINDS)}, sha256(coalesce(b, '')) AS base_sha256, coalesce(a, '') AS spans FROM t LEFT JOIN per_row USING (row)"""
