"""Secret scans over a trigram inverted index, on DataFrame functions only.

Each rule's regular expression is turned into a Boolean query over trigrams (an OR of ANDs). The index has a
posting for each text and trigram of those queries. A rule's postings are intersected into candidates, and
only candidates are run through the expression; rules without mandatory trigrams scan every text.
"""

from __future__ import annotations

import itertools
import re
from dataclasses import dataclass
from re import _constants as C
from re import _parser

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Rule:
    """Matches of ``pattern``, leftmost and not overlapping; those whose ``group`` has under ``least`` characters are dropped."""

    kind: str
    pattern: str
    group: int = 0
    least: int = 1
    base: bool = False


#: The three base rules of the contract, in its order; then the rules of well-known token formats.
RULES = (
    Rule("assign", r"""(?i:(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?)([A-Za-z0-9+/_.=-]+)""", 2, 12, True),
    Rule("access", r"AKIA[A-Z0-9]+", 0, 18, True),
    Rule("hex", r"[0-9a-f]+", 0, 16, True),
    Rule("private_key", r"-----BEGIN (?:RSA |EC |DSA |OPENSSH )?PRIVATE KEY-----"),
    Rule("repository_token", r"gh[pousr]_[A-Za-z0-9]{36,}"),
    Rule("chat_token", r"xox[abprs]-[A-Za-z0-9-]{10,}"),
    Rule("signed_token", r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}"),
    Rule("cloud_key", r"AIza[0-9A-Za-z_-]{35}"),
    Rule("payment_key", r"[sr]k_live_[0-9A-Za-z]{16,}"),
    Rule("url_password", r"[a-z][a-z0-9+]{1,15}://[A-Za-z0-9._-]{1,64}:[^\s:@/]{3,128}@[A-Za-z0-9.-]+"),
)

#: Strings that a stretch of an expression may stand for, before the derivation stops multiplying them out.
MOST = 128
Query = frozenset  # of frozensets of trigrams: any of them, all of its trigrams; {frozenset()} asks for nothing
ANY: Query = frozenset([frozenset()])


def _simplify(query: frozenset) -> Query:
    least = [q for q in query if not any(o < q for o in query)]
    return ANY if not least or len(least) > MOST else frozenset(least)


def _both(a: Query, b: Query) -> Query:
    return _simplify(frozenset(x | y for x in a for y in b)) if len(a) * len(b) <= 4 * MOST else (a if a != ANY else b)


def _of_strings(strings: set[str]) -> Query:
    return _simplify(frozenset(frozenset(s[i : i + 3] for i in range(len(s) - 2)) for s in strings))


def _walk(items: list) -> tuple[set[str] | None, Query]:
    """(all strings that a sequence stands for, or None if too many; trigrams that any match has)."""
    found, run, whole = ANY, {""}, True
    for op, arg in items:
        strings, query = _item(op, arg)
        if strings is not None and len(run) * len(strings) <= MOST:
            run = {a + b for a in run for b in strings}
            continue
        whole = False
        found = _both(_both(found, _of_strings(run)), query)
        run = strings if strings is not None else {""}
    return (run, _of_strings(run)) if whole else (None, _both(found, _of_strings(run)))


def _item(op: object, arg: object) -> tuple[set[str] | None, Query]:
    if op is C.LITERAL:
        return {chr(arg).lower()}, ANY
    if op is C.IN:
        chars: set[str] = set()
        for kind, value in arg:
            if kind is C.LITERAL:
                chars.add(chr(value).lower())
            elif kind is C.RANGE and value[1] - value[0] < 8:
                chars |= {chr(c).lower() for c in range(value[0], value[1] + 1)}
            else:
                return None, ANY
        return (chars, ANY) if len(chars) <= 8 else (None, ANY)
    if op is C.SUBPATTERN:
        return _walk(list(arg[3]))
    if op is C.BRANCH:
        parts = [_walk(list(p)) for p in arg[1]]
        if all(s is not None for s, _ in parts) and sum(len(s) for s, _ in parts) <= MOST:
            return set().union(*(s for s, _ in parts)), ANY
        queries = [q if s is None else _of_strings(s) for s, q in parts]
        return None, ANY if ANY in queries else _simplify(frozenset().union(*queries))
    if op in (C.MAX_REPEAT, C.MIN_REPEAT):
        low, high, body = arg
        strings, query = _walk(list(body))
        if strings is not None and high <= 4 and len(strings) ** high <= MOST:
            return {"".join(p) for n in range(low, high + 1) for p in itertools.product(strings, repeat=n)}, ANY
        if low and strings is not None:
            query = _of_strings(strings)
        return None, query if low else ANY
    if op is C.AT:
        return {""}, ANY
    return None, ANY


def trigram_query(pattern: str) -> Query | None:
    """Trigrams, in lower case, of any match of ``pattern``: an OR of ANDs; None where none is mandatory."""
    strings, query = _walk(list(_parser.parse(pattern, re.ASCII)))
    query = _of_strings(strings) if strings is not None else query
    return None if frozenset() in query else query


def text_key() -> Column:
    """Key of a row's postings. Rows that share one by chance are candidates together, which costs a scan and no result."""
    return F.xxhash64("doc_id", "text")


def build_index(docs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """Postings ``(trigram, key)`` of whole texts for the trigrams that the rules ask for; a table worth keeping between scans."""
    vocabulary = sorted({t for r in rules for q in trigram_query(r.pattern) or () for t in q})
    folded = docs.select(text_key().alias("key"), F.lower("text").alias("low")).where("low is not null")
    if not vocabulary:
        return folded.select(F.lit("").alias("trigram"), "key").where("false")
    return folded.select(F.explode(F.filter(F.array(*map(F.lit, vocabulary)), lambda t: F.contains(F.col("low"), t))).alias("trigram"), "key")


def candidates(index: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """``(key, rules array<int>)``: rules whose query the text's postings satisfy.

    The clauses are a handful of rows fixed by the rules, so they are broadcast; postings are counted per text
    and clause before the shuffle.
    """
    clauses = [(r, i, t, len(q)) for r, rule in enumerate(rules) for i, q in enumerate(trigram_query(rule.pattern) or ()) for t in sorted(q)]
    spark: SparkSession = index.sparkSession
    need = F.broadcast(spark.createDataFrame(clauses, "rule int, clause int, trigram string, need int"))
    met = index.join(need, "trigram").groupBy("key", "rule", "clause", "need").agg(F.count_distinct("trigram").alias("n")).where("n = need")
    return met.groupBy("key").agg(F.collect_set("rule").alias("rules"))


def _spans(hits: Column, gaps: Column, graded: Column, least: int, place: int) -> Column:
    """array<struct<start,kind,end>> from the matches, the stretches between them and the graded groups."""
    rows = F.transform(hits, lambda m, i: F.struct(F.length(F.get(gaps, i)).cast("int").alias("gap"), F.length(m).cast("int").alias("size"), (F.length(F.get(graded, i)) >= least).alias("ok")))
    row = lambda a, b: F.struct(a.cast("int").alias("start"), F.lit(place).alias("kind"), b.cast("int").alias("end"))
    state = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,kind:int,end:int>>").alias("out"))
    step = lambda s, x: F.struct((s["at"] + x["gap"] + x["size"]).alias("at"), F.when(x["ok"], F.concat(s["out"], F.array(row(s["at"] + x["gap"], s["at"] + x["gap"] + x["size"])))).otherwise(s["out"]).alias("out"))
    return F.aggregate(rows, state, step, lambda s: s["out"])


def find(docs: DataFrame, rules: tuple[Rule, ...] = RULES, index: DataFrame | None = None, name: str = "found") -> DataFrame:
    """All columns of ``docs`` and one called ``name``: array<struct<start,kind,end>> sorted by start, then rule.

    Offsets count code points, end exclusive; ``kind`` is the place of the rule in ``rules``. A null text has
    none. Repeated rows and null ids stay. ``index`` may be the stored postings of these texts.
    """
    own = candidates(build_index(docs, rules) if index is None else index, rules).withColumnRenamed("key", "_key").withColumnRenamed("rules", "_rules")
    rows = docs.withColumn("_key", text_key()).join(own, "_key", "left")
    empty = F.array().cast("array<string>")
    text = F.coalesce(F.col("text"), F.lit(""))
    hits, gaps, spans = {}, {}, {}
    for k, r in enumerate(rules):
        asked = F.lit(True) if trigram_query(r.pattern) is None else F.coalesce(F.array_contains("_rules", k), F.lit(False))
        pattern = r.pattern if r.group or r.least < 2 or not r.pattern.endswith("[0-9a-f]+") else r.pattern[:-1] + "{%d,}" % r.least
        hits[f"_m{k}"] = F.when(asked, F.regexp_extract_all(text, F.lit(pattern), F.lit(0))).otherwise(empty)
        gaps[f"_g{k}"] = F.when(F.size(f"_m{k}") > 0, F.split(text, pattern, -1)).otherwise(empty)
        if r.group:
            gaps[f"_v{k}"] = F.when(F.size(f"_m{k}") > 0, F.regexp_extract_all(text, F.lit(pattern), F.lit(r.group))).otherwise(empty)
        spans[f"_s{k}"] = _spans(F.col(f"_m{k}"), F.col(f"_g{k}"), F.col(f"_v{k}" if r.group else f"_m{k}"), r.least, k)
    rows = rows.withColumns(hits).withColumns(gaps).withColumns(spans)
    return rows.select(*[F.col(c) for c in docs.columns], F.sort_array(F.concat(*[F.col(s) for s in spans])).alias(name))


def report(docs: DataFrame, rules: tuple[Rule, ...] = RULES, index: DataFrame | None = None) -> DataFrame:
    """``(doc_id, n_<base kind>..., base_sha256, spans)``, one row for each row of ``docs``; see ``find``."""
    found = find(docs.select("doc_id", "text"), rules, index).select("doc_id", "found")
    kinds = F.array(*[F.lit(r.kind) for r in rules])
    shown = lambda a: F.array_join(F.transform(a, lambda s: F.concat_ws(":", F.get(kinds, s["kind"]), s["start"].cast("string"), s["end"].cast("string"))), ",")
    base = [k for k, r in enumerate(rules) if r.base]
    own = lambda k: F.filter("found", lambda s: s["kind"] == k)
    counts = [F.size(own(k)).cast("bigint").alias(f"n_{rules[k].kind}") for k in base]
    only = F.filter("found", lambda s: s["kind"].isin(base))
    return found.select("doc_id", *counts, F.sha2(shown(only), 256).alias("base_sha256"), shown(F.col("found")).alias("spans"))


def redact(docs: DataFrame, rules: tuple[Rule, ...] = RULES, mark: str = "[SECRET]") -> DataFrame:
    """``docs`` with every found span, overlaps merged, replaced by ``mark``; a known ``n_chars`` follows the new text.

    Texts without a span, and null texts, stay as they are. Columns and rows stay.
    """
    found = find(docs, rules, name="_found")
    state = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<a:int,b:int>>").alias("keep"))
    step = lambda s, x: F.struct(F.greatest(s["at"], x["end"]).alias("at"), F.when((x["start"] > s["at"]) | (F.size(s["keep"]) == 0), F.concat(s["keep"], F.array(F.struct(s["at"].alias("a"), x["start"].alias("b"))))).otherwise(s["keep"]).alias("keep"))
    kept = F.aggregate("_found", state, step)
    rows = found.withColumn("_kept", F.when(F.size("_found") > 0, kept))
    pieces = F.transform("_kept.keep", lambda p: F.col("text").substr(p["a"] + 1, p["b"] - p["a"]))
    tail = F.col("text").substr(F.col("_kept.at") + 1, F.length("text"))
    rows = rows.withColumn("_text", F.when(F.col("_kept").isNull(), F.col("text")).otherwise(F.concat(F.array_join(pieces, mark), F.lit(mark), tail)))
    out = [F.col("_text").alias(c) if c == "text" else F.when(F.col(c).isNotNull() & F.col("_kept").isNotNull(), F.length("_text").cast(docs.schema[c].dataType)).otherwise(F.col(c)).alias(c) if c == "n_chars" else F.col(c) for c in docs.columns]
    return rows.select(*out)
