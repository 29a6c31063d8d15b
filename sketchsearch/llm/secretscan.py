"""Secret scans through a trigram inverted index, with built-in functions only.

A Boolean trigram query is derived from each rule's regular expression (trigrams.py),
from the expression alone; one without a mandatory trigram gives TRUE. The index keeps postings (trigram, block ->
documents) for the trigrams that some rule asks for; a rule's candidates are the
documents whose postings satisfy its query; candidates are verified with the
rule's expression. Rules whose query is TRUE scan every text.

Postings carry a document's key (a hash of doc_id and text, so null ids, repeated
rows and ties need no special care; if two rows should share a key, each is a
candidate where either is, and verification decides). They are pre-aggregated
per (trigram, block), blocks being spread by the key, so a trigram found in every
document makes many small postings, not one long one.

Texts are scanned whole; a null text counts as empty. An empty table gives an
empty result. Only doc_id and text are read, so other columns cannot clash.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .trigrams import leaves, query_of

WORD = 62
CHUNK = 64


@dataclass(frozen=True)
class Rule:
    kind: str
    pattern: str  # legal in Java and RE2
    folded: bool = False  # looked up in lower-cased text
    least: int = 0  # least length in characters of the counted group
    group: int = 0


_KEYWORD = "password|passwd|secret|token|api_?key"


def _either_case(word: str) -> str:
    return re.sub("[a-z]", lambda m: f"[{m[0].upper()}{m[0]}]", word)


#: The three base kinds in their fixed order, then the kinds this scan adds.
RULES = (
    Rule("assign", rf"({_either_case(_KEYWORD)})[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)", True, 12, 2),
    Rule("access", r"AKIA[A-Z0-9]+", least=18),
    Rule("hex", r"[0-9a-f]{16,}"),
    Rule("pem", r"-----BEGIN [A-Z ]*PRIVATE KEY-----"),
    Rule("github", r"gh[pousr]_[A-Za-z0-9]{36,}"),
    Rule("slack", r"xox[abprs]-[A-Za-z0-9-]{10,}"),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]{10,}\.[A-Za-z0-9_-]{10,}\.[A-Za-z0-9_-]{10,}"),
)
BASE_KINDS = ("assign", "access", "hex")


def rule_queries(rules=RULES) -> dict[str, tuple | str | None]:
    return {r.kind: query_of(r.pattern, r.folded) for r in rules}


def vocabulary(rules=RULES) -> list[tuple[str, bool]]:
    """The trigrams some rule asks for, with whether they are looked up in lower-cased text."""
    queries = rule_queries(rules)
    return sorted({(t, r.folded) for r in rules for t in leaves(queries[r.kind])})


def _keyed(docs: DataFrame) -> DataFrame:
    text = F.coalesce(F.col("text"), F.lit(""))
    return docs.select("doc_id", text.alias("text")).withColumn("key", F.xxhash64("doc_id", "text"))


def postings(docs: DataFrame, rules=RULES, n_blocks: int = 4096) -> DataFrame:
    """The inverted index: (trigram, block, keys), for the trigrams of vocabulary()."""
    words = vocabulary(rules)
    rows = _keyed(docs).withColumn("low", F.lower("text"))
    has = [F.when(F.contains(F.col("low" if folded else "text"), F.lit(t)), F.lit(i).cast("short")) for i, (t, folded) in enumerate(words)]
    rows = rows.select("key", F.explode(F.array_compact(F.array(*has))).alias("trigram"))
    block = F.pmod(F.col("key"), F.lit(n_blocks)).cast("int")
    return rows.groupBy("trigram", block.alias("block")).agg(F.collect_set("key").alias("keys"))


def _holds(query: tuple | str | None, number: dict) -> Column:
    """Whether a document's masks (a word of WORD bits for each WORD trigrams) satisfy a query."""
    if query is None:
        return F.lit(True)
    if isinstance(query, str):
        word, bit = divmod(number[query], WORD)
        return F.col(f"mask{word}").bitwiseAND(F.lit(1 << bit)) != 0
    parts = [_holds(q, number) for q in query[1] if not (query[0] == "and" and isinstance(q, str))]
    if query[0] == "and":  # one test for all trigrams of a word
        words: dict[int, int] = {}
        for q in query[1]:
            if isinstance(q, str):
                word, bit = divmod(number[q], WORD)
                words[word] = words.get(word, 0) | 1 << bit
        parts += [F.col(f"mask{w}").bitwiseAND(F.lit(bits)) == F.lit(bits) for w, bits in sorted(words.items())]
    out = parts[0]
    for p in parts[1:]:
        out = out & p if query[0] == "and" else out | p
    return out


def candidates(index: DataFrame, rules=RULES) -> DataFrame:
    """(key, rules): for each document that satisfies a query, a bit for each such rule.

    The postings of a block are intersected document by document: the trigrams of
    a document become bit masks, against which each query is tested.
    """
    words = vocabulary(rules)
    queries = rule_queries(rules)
    n_words = max(1, -(-len(words) // WORD))
    bit = F.expr(f"shiftleft(1L, cast(trigram % {WORD} as int))")
    masks = index.select(F.explode("keys").alias("key"), (F.col("trigram") / WORD).cast("int").alias("word"), bit.alias("bit"))
    masks = masks.groupBy("key").agg(*[F.bit_or(F.when(F.col("word") == w, F.col("bit")).otherwise(F.lit(0).cast("long"))).alias(f"mask{w}") for w in range(n_words)])
    bits = F.lit(0).cast("long")
    for i, r in enumerate(rules):
        number = {t: n for n, (t, folded) in enumerate(words) if folded == r.folded}
        if queries[r.kind] is not None:
            bits = bits + F.when(_holds(queries[r.kind], number), F.lit(1 << i)).otherwise(F.lit(0))
    return masks.select("key", bits.alias("rules")).where("rules != 0")


_SPANS = "cast(array() as array<struct<start:int,rank:int,stop:int>>)"


def spans_of(text: Column, rule: Rule, rank: int) -> Column:
    """All matches of a rule that are long enough, as an array of (start, rank, stop), in code points.

    The gaps between matches come from split(), the matches from regexp_extract_all();
    running sums of their lengths are the offsets. Sums run over chunks of CHUNK
    matches and over the chunks, so that many matches do not cost their square.
    """
    gaps = F.transform(F.split(text, rule.pattern, -1), lambda g: F.length(g))
    found = F.regexp_extract_all(text, F.lit(rule.pattern), F.lit(0))

    def counted(m: Column) -> Column:
        return F.length(m if rule.group == 0 else F.regexp_extract(m, rule.pattern, rule.group))

    steps = F.zip_with(gaps, found, lambda g, m: F.struct(g.alias("g"), F.length(m).alias("m"), counted(m).alias("c")))
    steps = F.filter(steps, lambda s: s["m"].isNotNull())
    numbers = F.sequence(F.lit(0), F.ceil(F.size(found) / CHUNK).cast("int") - 1)
    chunks = F.transform(numbers, lambda k: F.slice(steps, k * CHUNK + 1, F.lit(CHUNK)))
    sums = F.transform(chunks, lambda chunk: F.aggregate(chunk, F.lit(0), lambda n, s: n + s["g"] + s["m"]))
    offsets = F.aggregate(
        sums, F.struct(F.lit(0).alias("at"), F.expr("cast(array() as array<int>)").alias("got")),
        lambda acc, n: F.struct((acc["at"] + n).alias("at"), F.concat(acc["got"], F.array(acc["at"])).alias("got")),
    )["got"]

    def walked(chunk: Column, offset: Column) -> Column:
        def step(acc: Column, s: Column) -> Column:
            start = acc["at"] + s["g"]
            span = F.struct(start.alias("start"), F.lit(rank).alias("rank"), (start + s["m"]).alias("stop"))
            return F.struct((start + s["m"]).alias("at"), F.when(s["c"] >= rule.least, F.concat(acc["got"], F.array(span))).otherwise(acc["got"]).alias("got"))

        return F.aggregate(chunk, F.struct(offset.alias("at"), F.expr(_SPANS).alias("got")), step)["got"]

    return F.when(F.regexp_like(text, F.lit(rule.pattern)), F.flatten(F.zip_with(chunks, offsets, walked))).otherwise(F.expr(_SPANS))


def scan(docs: DataFrame, rules=RULES, n_blocks: int = 4096) -> DataFrame:
    """(doc_id, text, spans): every row of docs with its spans (kind, start, stop), by start, then kind's order."""
    queries = rule_queries(rules)
    found = candidates(postings(docs, rules, n_blocks), rules)
    rows = _keyed(docs).join(found, "key", "left").withColumn("rules", F.coalesce("rules", F.lit(0).cast("long")))
    none = F.expr(_SPANS)
    parts = []
    for i, r in enumerate(rules):
        hits = spans_of(F.col("text"), r, i)
        if queries[r.kind] is not None:
            hits = F.when(F.col("rules").bitwiseAND(F.lit(1 << i)) != 0, hits).otherwise(none)
        parts.append(hits)
    kinds = F.array(*[F.lit(r.kind) for r in rules])
    rows = rows.select("doc_id", "text", F.array_sort(F.concat(*parts)).alias("found"))
    named = F.transform("found", lambda s: F.struct(F.element_at(kinds, s["rank"] + 1).alias("kind"), s["start"].alias("start"), s["stop"].alias("stop")))
    return rows.select("doc_id", "text", named.alias("spans"))


def spans_text(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"], s["stop"])), ",")


def redact(found: DataFrame, mark: str = "[secret]") -> DataFrame:
    """scan()'s rows with `redacted`: the text with every span replaced by a mark, overlapping ones as one."""
    start = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))
    walked = F.aggregate(
        "spans",
        start,
        lambda acc, s: F.struct(
            F.greatest(acc["at"], s["stop"]).alias("at"),
            F.when(s["start"] >= acc["at"], F.concat(acc["out"], F.substring(F.col("text"), acc["at"] + 1, s["start"] - acc["at"]), F.lit(mark))).otherwise(acc["out"]).alias("out"),
        ),
    )
    rest = F.substring(F.col("text"), walked["at"] + 1, F.length("text"))
    return found.withColumn("redacted", F.concat(walked["out"], rest))
