"""Secret scans: known patterns, plus sliding-window Shannon entropy over candidate strings.

Everything is an expression over one row: matches and the gaps between them give code-point spans, and
the entropy of each window follows from the one before by one count up and one count down, so a
candidate costs one pass.  Candidates are looked for in what the spans of known patterns leave of a text, so
that of a joined string each part is judged by itself.  One is flagged when any window of its character class
reaches the class's threshold, unless an allow-list pattern matches it: a placeholder word clears the whole
candidate that it stands in, and strings of letters alone are words.

DataFrame functions only; no shuffle.  A null text is empty; empty texts have no spans; repeated rows
are scanned each; candidates of any length are scanned whole.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: The known patterns, in the order in which kinds are listed.
ASSIGN = r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{12,}"
HEX = r"[0-9a-f]{32,}"
ASSIGN_VALUE = 8
KINDS = ("assign", "access", "hex", "entropy")

#: Candidate strings, and the symbols whose counts are kept.
CANDIDATE = r"[A-Za-z0-9+/=_-]{20,}"
SYMBOLS = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/=_-"


@dataclass(frozen=True)
class CharClass:
    """Candidates that ``pattern`` matches whole need ``bits`` in some window of ``window`` symbols."""

    pattern: str
    window: int
    bits: float


#: The first class that fits decides.
CLASSES = (CharClass(r"^[0-9a-fA-F]+$", 20, 3.05), CharClass(r"^[A-Za-z0-9+/=_-]+$", 20, 3.65))

#: Words, numbers, runs of one symbol, rulers and placeholders.
ALLOW = (
    r"^[A-Za-z]+$",
    r"^[0-9]+$",
    r"^[^A-Za-z0-9]+$",
    r"^[A-Za-z]+([_/-]+[A-Za-z]+)*$",
    r"(?i)example|sample|placeholder|dummy|changeme|your[_-]",
    r"(?i)0123456789|123456789abc|abcdefghij",
    r"(.)\1{7,}",
)


def _located(text: Column, pattern: str, group: int = 0) -> tuple[Column, Column, Column]:
    """Matches, the asked group of each, and the pieces of text between them; nothing where nothing matches."""
    none = F.array().cast("array<string>")
    has = text.rlike(pattern)
    all_ = lambda g: F.when(has, F.regexp_extract_all(text, F.lit(pattern), F.lit(g))).otherwise(none)
    return all_(0), all_(group), F.when(has, F.split(text, pattern, -1)).otherwise(none)


RUN = 256


def _running(values: Column, op, kind: str = "bigint") -> Column:
    """``op`` over each element and all before it; in runs of ``RUN``, so that no long array is built step by step."""
    none = F.array().cast(f"array<{kind}>")
    last = lambda a: F.element_at(a, -1)
    runs = F.transform(F.sequence(F.lit(0), F.floor((F.size(values) - 1) / RUN).cast("int")), lambda i: F.slice(values, i * RUN + 1, F.lit(RUN)))
    own = F.transform(runs, lambda r: F.aggregate(r, none, lambda acc, x: F.array_append(acc, F.when(F.size(acc) > 0, op(last(acc), x)).otherwise(x))))
    carried = F.aggregate(
        own,
        F.struct(F.array().cast(f"array<struct<r:array<{kind}>,c:{kind}>>").alias("out"), F.lit(None).cast(kind).alias("c")),
        lambda acc, r: F.struct(
            F.array_append(acc["out"], F.struct(r.alias("r"), acc["c"].alias("c"))).alias("out"),
            F.when(acc["c"].isNull(), last(r)).otherwise(op(acc["c"], last(r))).alias("c"),
        ),
        lambda acc: acc["out"],
    )
    joined = F.flatten(F.transform(carried, lambda x: F.transform(x["r"], lambda v: F.when(x["c"].isNull(), v).otherwise(op(x["c"], v)))))
    return F.when(F.size(values) > 0, joined).otherwise(none)


def _spans(matches: Column, gaps: Column, ok: Column) -> Column:
    """Structs (start, end, at, string) of the matches that ``ok`` keeps; ends are running sums of lengths."""
    steps = F.transform(F.arrays_zip(F.slice(gaps, 1, F.size(matches)).alias("g"), matches.alias("m")), lambda x: (F.length(x["g"]) + F.length(x["m"])).cast("bigint"))
    ends = _running(steps, lambda a, b: a + b)
    return F.filter(
        F.transform(F.arrays_zip(matches.alias("m"), ends.alias("e"), ok.alias("ok")), lambda x: F.struct((x["e"] - F.length(x["m"])).alias("s"), x["e"].alias("e"), x["m"].alias("m"), x["ok"].alias("ok"))),
        lambda x: x["ok"],
    )


def _replaced(df: DataFrame, new: str, put) -> DataFrame:
    """``df`` with ``new``: its ``__text`` with each of its ``__spans`` (s, e; sorted) replaced by ``put(span)``.

    ``put`` is also given ``at``, how far the spans before this one reach.  Pieces of text are cut from what a run of
    ``RUN`` spans covers, so that a long text is not read from its start for each of them.
    """
    df = df.withColumn("__reach", F.concat(F.array(F.lit(0).cast("bigint")), _running(F.transform("__spans", lambda x: x["e"]), lambda a, b: F.greatest(a, b))))
    zipped = F.arrays_zip(F.col("__spans").alias("x"), F.slice("__reach", 1, F.size("__spans")).alias("at"))
    df = df.withColumn("__placed", F.transform(zipped, lambda z: F.struct(z["x"]["s"].alias("s"), z["x"]["e"].alias("e"), z["at"].alias("at"))))
    cut = lambda t, a, n: F.substr(t, (a + 1).cast("int"), F.greatest(n, F.lit(0)).cast("int"))
    firsts = F.sequence(F.lit(1), F.greatest(F.size("__placed"), F.lit(1)), F.lit(RUN))
    runs = F.transform(firsts, lambda i: F.slice("__placed", i, F.lit(RUN)))
    runs = F.transform(runs, lambda r: F.struct(r.alias("r"), F.element_at(r, 1)["at"].alias("at"), cut(F.col("__text"), F.element_at(r, 1)["at"], F.element_at(r, -1)["s"] - F.element_at(r, 1)["at"]).alias("t")))
    parts = F.transform(runs, lambda z: F.array_join(F.transform(z["r"], lambda x: F.concat(cut(z["t"], x["at"] - z["at"], x["s"] - x["at"]), put(x))), ""))
    last = F.element_at("__reach", -1)
    whole = F.concat(F.array_join(parts, ""), cut(F.col("__text"), last, F.length("__text") - last))
    return df.withColumn(new, F.when(F.size("__spans") > 0, whole).otherwise(F.col("__text"))).drop("__reach", "__placed")


def peak_entropy(string: Column, window: int) -> Column:
    """The largest Shannon entropy, in bits, of any ``window`` neighbouring symbols; 0 for shorter strings.

    State: the counts, the sum S of c * log2(c) over them, and the best so far; the entropy is
    log2(w) - S / w.  Each step drops the symbol that leaves and adds the one that enters.
    """
    term = F.array(*[F.lit(c * math.log2(c) if c else 0.0) for c in range(window + 2)])
    f = lambda c: F.element_at(term, c + 1)
    at = F.transform(F.split(string, ""), lambda ch: F.instr(F.lit(SYMBOLS), ch))
    pairs = F.transform(at, lambda x, i: F.struct(x.alias("into"), F.when(i >= window, F.element_at(at, (i - window + 1).cast("int"))).otherwise(F.lit(0)).alias("out"), i.alias("i")))
    start = F.struct(F.array_repeat(F.lit(0), len(SYMBOLS) + 1).alias("n"), F.lit(0.0).alias("s"), F.lit(0.0).alias("best"))

    def step(acc: Column, x: Column) -> Column:
        c_out = F.element_at(acc["n"], x["out"] + 1)
        c_in = F.element_at(acc["n"], x["into"] + 1)
        moved = F.when(x["out"] == 0, f(c_in + 1) - f(c_in)).otherwise(f(c_in + 1) - f(c_in) - f(c_out) + f(c_out - 1))
        s = acc["s"] + F.when(x["into"] == x["out"], F.lit(0.0)).otherwise(moved)
        n = F.transform(acc["n"], lambda c, k: c + F.when((k == x["into"]) & (k > 0), 1).otherwise(0) - F.when((k == x["out"]) & (k > 0), 1).otherwise(0))
        best = F.when(x["i"] >= window - 1, F.greatest(acc["best"], F.lit(math.log2(window)) - s / F.lit(float(window)))).otherwise(acc["best"])
        return F.struct(n.alias("n"), s.alias("s"), best.alias("best"))

    return F.aggregate(pairs, start, step)["best"]


def _suspicious(string: Column, classes: tuple[CharClass, ...], allow: tuple[str, ...]) -> Column:
    verdict = F.lit(False)
    for c in reversed(classes):
        verdict = F.when(string.rlike(c.pattern), peak_entropy(string, c.window) >= c.bits).otherwise(verdict)
    allowed = F.lit(False)
    for p in allow:
        allowed = allowed | string.rlike(p)
    return F.when(allowed, F.lit(False)).otherwise(verdict)


def scan(docs: DataFrame, text: str = "text", keep: tuple[str, ...] = ("doc_id",), classes: tuple[CharClass, ...] = CLASSES, allow: tuple[str, ...] = ALLOW) -> DataFrame:
    """``keep`` columns plus an array of spans (start, end, string) for each kind.

    Of assignments the whole match is the span; the value in it must have 8 characters or more.
    """
    t = F.coalesce(F.col(f"`{text}`").cast("string"), F.lit(""))
    row = F.struct(*[F.col(f"`{c}`") for c in keep]).alias("__keep")  # apart from the names of the kinds
    stages = []
    for kind, pattern, group in (("assign", ASSIGN, 2), ("access", ACCESS, 0), ("hex", HEX, 0)):
        m, g, gaps = _located(F.col("__text"), pattern, group)
        stages += [m.alias(f"m_{kind}"), gaps.alias(f"p_{kind}")] + ([g.alias("v_assign")] if group else [])
    df = docs.select(row, t.alias("__text")).select("__keep", "__text", *stages)
    yes = lambda m: F.transform(m, lambda x: F.lit(True))
    df = df.select(
        "__keep",
        "__text",
        _spans(F.col("m_assign"), F.col("p_assign"), F.transform("v_assign", lambda v: F.length(v) >= ASSIGN_VALUE)).alias("assign"),
        _spans(F.col("m_access"), F.col("p_access"), yes(F.col("m_access"))).alias("access"),
        _spans(F.col("m_hex"), F.col("p_hex"), yes(F.col("m_hex"))).alias("hex"),
    )
    known = F.array_sort(F.transform(F.concat("assign", "access", "hex"), lambda x: F.struct(x["s"].alias("s"), x["e"].alias("e"))))
    blanks = lambda x: F.repeat(F.lit(" "), F.greatest(x["e"] - F.greatest(x["s"], x["at"]), F.lit(0)).cast("int"))
    df = _replaced(df.withColumn("__spans", known), "__left", blanks)
    m, _, gaps = _located(F.col("__left"), CANDIDATE)
    df = df.select("__keep", "assign", "access", "hex", m.alias("m"), gaps.alias("p"))
    entropy = _spans(F.col("m"), F.col("p"), F.transform("m", lambda s: _suspicious(s, classes, allow)))
    return df.select(*[F.col("__keep")[c].alias(c) for c in keep], "assign", "access", "hex", entropy.alias("entropy"))


def _listed(kinds: tuple[str, ...]) -> Column:
    """kind:start:end of all spans by start, then kind as listed, comma-joined."""

    def tag(i: int, kind: str) -> Column:
        return F.transform(kind, lambda x: F.struct(x["s"].alias("s"), F.lit(i).alias("i"), F.concat_ws(":", F.lit(kind), x["s"], x["e"]).alias("t")))

    tagged = [tag(i, k) for i, k in enumerate(kinds)]
    return F.concat_ws(",", F.transform(F.array_sort(F.concat(*tagged)), lambda x: x["t"]))


def digest(scanned: DataFrame, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Counts of the known kinds, a hash of their spans, and all spans as a string."""
    return scanned.select(
        *[F.col(f"`{c}`") for c in keep],
        F.size("assign").cast("long").alias("n_assign"),
        F.size("access").cast("long").alias("n_access"),
        F.size("hex").cast("long").alias("n_hex"),
        F.sha2(_listed(KINDS[:3]).cast("binary"), 256).alias("base_sha256"),
        _listed(KINDS).alias("spans"),
    )


def redact(docs: DataFrame, text: str = "text", mark: str = "[SECRET]") -> DataFrame:
    """``docs`` with every span of every kind replaced by ``mark``; overlapping spans give one mark."""
    whole = F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("__row")  # apart from the names of the kinds
    found = scan(docs.select(whole, F.col(f"`{text}`").cast("string").alias("__text")), "__text", ("__row", "__text"))
    spans = F.array_sort(F.transform(F.concat(*KINDS), lambda x: F.struct(x["s"].alias("s"), x["e"].alias("e"))))
    found = _replaced(found.select("__row", "__text", spans.alias("__spans")), "__new", lambda x: F.when(x["s"] >= x["at"], F.lit(mark)).otherwise(F.lit("")))
    out = [F.when(F.col("__text").isNotNull(), F.col("__new")).alias(c) if c == text else F.col("__row")[c].alias(c) for c in docs.columns]
    return found.select(*out)


ORACLE_SQL = f"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS t FROM documents),
raw AS (
  SELECT rid, 0 AS ko, regexp_extract_all(t, '{ASSIGN.replace("'", "''")}') AS m, regexp_extract_all(t, '{ASSIGN.replace("'", "''")}', 2) AS g, string_split_regex(t, '{ASSIGN.replace("'", "''")}') AS p FROM d
  UNION ALL SELECT rid, 1, regexp_extract_all(t, '{ACCESS}'), NULL, string_split_regex(t, '{ACCESS}') FROM d
  UNION ALL SELECT rid, 2, regexp_extract_all(t, '{HEX}'), NULL, string_split_regex(t, '{HEX}') FROM d),
located AS (
  SELECT rid, ko, m[i] AS s, g[i] AS v,
         CAST(list_sum(list_transform(p[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(m[1:i-1], lambda x: length(x))), 0) AS BIGINT) AS a
  FROM (SELECT *, unnest(range(1, len(m) + 1)) AS i FROM raw)),
base AS (SELECT rid, ko, a, a + length(s) AS e FROM located WHERE ko IN (1, 2) OR (ko = 0 AND length(v) >= {ASSIGN_VALUE})),
reached AS (SELECT *, coalesce(max(e) OVER (PARTITION BY rid ORDER BY a, e, ko ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS r FROM base),
blanked AS (
  SELECT rid, max(e) AS r, string_agg(substr(t, r + 1, greatest(0, a - r)) || repeat(' ', greatest(0, e - greatest(a, r))), '' ORDER BY a, e, ko) AS x
  FROM reached JOIN d USING (rid) GROUP BY rid),
remains AS (SELECT rid, CASE WHEN r IS NULL THEN t ELSE x || substr(t, r + 1) END AS t FROM d LEFT JOIN blanked USING (rid)),
candidates AS (
  SELECT rid, m[i] AS s, CAST(list_sum(list_transform(p[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(m[1:i-1], lambda x: length(x))), 0) AS BIGINT) AS a
  FROM (SELECT *, unnest(range(1, len(m) + 1)) AS i FROM (SELECT rid, regexp_extract_all(t, '{CANDIDATE}') AS m, string_split_regex(t, '{CANDIDATE}') AS p FROM remains))),
hot AS (
  SELECT rid, 3 AS ko, a, a + length(s) AS e FROM candidates
  WHERE NOT ({' OR '.join(f"regexp_matches(s, '{p}')" for p in ALLOW if chr(92) + '1' not in p)})
    AND NOT ({' OR '.join(f"contains(s, '{c * 8}')" for c in SYMBOLS)})
    AND list_max(list_transform(range(1, length(s) - 18), lambda i: list_aggregate(string_split(substr(s, i, 20), ''), 'entropy')))
        >= CASE WHEN regexp_matches(s, '{CLASSES[0].pattern}') THEN {CLASSES[0].bits} ELSE {CLASSES[1].bits} END),
named AS (SELECT rid, ko, a, e, ['assign', 'access', 'hex', 'entropy'][ko + 1] || ':' || a || ':' || e AS x FROM (SELECT * FROM base UNION ALL SELECT * FROM hot)),
per AS (
  SELECT rid, count(*) FILTER (ko = 0) AS n0, count(*) FILTER (ko = 1) AS n1, count(*) FILTER (ko = 2) AS n2,
         string_agg(x, ',' ORDER BY a, ko) FILTER (ko < 3) AS b, string_agg(x, ',' ORDER BY a, ko) AS x
  FROM named GROUP BY rid)
SELECT doc_id, coalesce(n0, 0) AS n_assign, coalesce(n1, 0) AS n_access, coalesce(n2, 0) AS n_hex,
       sha256(coalesce(b, '')) AS base_sha256, coalesce(x, '') AS spans
FROM d LEFT JOIN per USING (rid)
"""
