"""Secret scan over an incremental ledger of blobs, in DataFrame functions only.

Every version of every path is addressed by the SHA-256 of its content. The ledger is a table to which each run appends: a row says that a
blob was scanned under some rule versions and what each found. A run scans only the (blob, rule version)
pairs that the ledger lacks, each from one path of the blob, appends them, and then joins what the ledger says to all paths.

The path that stands for a blob is chosen from addresses alone. Texts meet the choice by path and address, so copies of one content never gather in one task,
and only chosen texts reach the regexes. Where few pairs are unseen they are sent to the texts, which then stay where they are.
To be masked, only texts that may hold a find are moved, once more: a filter of bits, sent to all tasks, lets the others stay where they are.

Null texts are empty texts. A null path stays a null path. Repeated rows are repeated paths: each gets
the findings; a content that is tied to several paths is scanned from the least. Very long texts are scanned whole, as one value. An empty table gives an empty result.
Extra columns, of any name, are ignored, and kept by `redacted`.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from .common import joined, shared_path, table, written


@dataclass(frozen=True)
class Rule:
    """kind: name in the spans. secret: the regex group whose length counts (0: whole match)."""

    kind: str
    pattern: str
    least: int
    secret: int = 0
    version: int = 1

    @property
    def id(self) -> str:
        return f"{self.kind}@{self.version}"


# The three base kinds, in the order that breaks ties.
# A greedy run that is too short can hold no match of its own, so the length of the last two stands in their patterns.
BASE_RULES = (
    Rule("assign", r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 12, secret=2),
    Rule("access", r"AKIA[A-Z0-9]{14,}", 18),
    Rule("hex", r"[0-9a-f]{16,}", 16),
)
#: Kinds that this library adds.
MORE_RULES = (
    Rule("pem", r"-----BEGIN [A-Z ]*PRIVATE KEY-----", 1),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]{10,}\.[A-Za-z0-9_-]{10,}\.[A-Za-z0-9_-]{10,}", 1),
    Rule("forge", r"gh[pousr]_[A-Za-z0-9]{36,}", 1),
)
RULES = BASE_RULES + MORE_RULES

#: So many unseen pairs at most are broadcast, some 6 MB: enough for a small addition to a ledger. A first scan of a corpus moves its texts once, at any size.
FEW = 20_000
SPAN = "array<struct<start:int,kind:int,end:int>>"
LEDGER = f"blob string, rules array<string>, found array<struct<rule:string,spans:{SPAN}>>"


def spans_of(text: Column, rule: Rule, order: int) -> Column:
    """Leftmost non-overlapping matches of one rule, as code point spans.

    The text is what lies between the matches and the matches in turn, so running sums of both
    lengths give the places. Texts without a match take one regex pass.
    """
    found = F.regexp_extract_all(text, F.lit(rule.pattern), F.lit(0))
    between = F.split(text, rule.pattern, -1)
    start = F.struct(F.lit(0).alias("at"), F.array().cast(SPAN).alias("out"))

    def step(state: Column, pair: Column) -> Column:
        begin = state["at"] + F.char_length(pair["gap"])
        end = begin + F.char_length(pair["hit"])
        secret = F.regexp_extract(pair["hit"], rule.pattern, rule.secret) if rule.secret else pair["hit"]
        span = F.struct(begin.alias("start"), F.lit(order).alias("kind"), end.alias("end"))
        return F.struct(end.alias("at"), F.when(F.char_length(secret) >= rule.least, F.concat(state["out"], F.array(span))).otherwise(state["out"]).alias("out"))

    pairs = F.zip_with(F.slice(between, 1, F.size(found)), found, lambda gap, hit: F.struct(gap.alias("gap"), hit.alias("hit")))
    return F.when(F.size(found) > 0, F.aggregate(pairs, start, step, lambda s: s["out"])).otherwise(F.array().cast(SPAN))


def blobs(paths: DataFrame, path: str, text: str) -> DataFrame:
    """(path, blob, text): each row with the address of its content."""
    body = F.coalesce(F.col(text), F.lit(""))
    return paths.select(F.col(path).alias("path"), F.sha2(body, 256).alias("blob"), body.alias("text"))


def read_ledger(spark: SparkSession, ledger: str) -> DataFrame:
    """The ledger at this path; empty before its first run."""
    try:
        return spark.read.schema(LEDGER).parquet(ledger)
    except AnalysisException:
        return spark.createDataFrame([], LEDGER)


def unseen(heads: DataFrame, ledger: DataFrame, rules=RULES) -> DataFrame:
    """(blob, path, rules): for each blob the rules that the ledger lacks, if any, and the path to scan it from. heads: (path, blob)."""
    wanted = F.array(*[F.lit(r.id) for r in rules])
    seen = ledger.groupBy("blob").agg(F.array_distinct(F.flatten(F.collect_list("rules"))).alias("seen"))
    todo = heads.groupBy("blob").agg(F.min("path").alias("path")).join(seen, "blob", "left")
    return todo.select("blob", "path", F.array_except(wanted, F.coalesce("seen", F.array().cast("array<string>"))).alias("rules")).where(F.size("rules") > 0)


def scan(addressed: DataFrame, todo: DataFrame, rules=RULES, few: int = FEW, watch: Observation | None = None) -> DataFrame:
    """(blob, found): the rules of `todo` that find anything in a blob, with their spans. watch counts the texts that the regexes read.

    todo must be a written table: its rules are then values of a row, and no regex can be asked before the row is chosen.
    """
    picked = todo.select(F.col("path").alias("p"), F.col("blob").alias("b"), "rules")
    # a row of the unseen is some 300 bytes, so few of them are a broadcast of checked size
    picked = F.broadcast(picked) if todo.count() <= few else picked.hint("shuffle_hash")
    texts = addressed.join(picked, addressed["path"].eqNullSafe(picked["p"]) & (addressed["blob"] == picked["b"])).select("path", "blob", "text", "rules")
    if not todo.join(addressed.groupBy("path", "blob").agg(F.count("*").alias("n")).where("n > 1").select(F.col("blob").alias("b")), F.col("blob") == F.col("b"), "left_semi").isEmpty():
        texts = texts.dropDuplicates(["blob"])
    if watch is not None:
        texts = texts.observe(watch, F.count("*").alias("texts"))
    spans = texts.select("blob", *[F.when(F.array_contains("rules", r.id), spans_of(F.col("text"), r, k)).alias(f"s{k}") for k, r in enumerate(rules)])
    rows = F.array(*[F.struct(F.lit(r.id).alias("rule"), F.col(f"s{k}").alias("spans")) for k, r in enumerate(rules)])
    return spans.select("blob", F.filter(rows, lambda x: F.size(x["spans"]) > 0).alias("found"))


def update(docs: DataFrame, ledger: str, path: str = "doc_id", text: str = "text", rules=RULES, few: int = FEW, watch: Observation | None = None) -> DataFrame:
    """Scans what the ledger at this path lacks and appends it. Returns (path, blob) of every row of docs."""
    addressed = blobs(docs, path, text)
    heads = written(addressed.select("path", "blob"), "heads")
    todo = written(unseen(heads, read_ledger(docs.sparkSession, ledger), rules), "unseen")
    found = scan(addressed, todo, rules, few, watch).withColumnRenamed("blob", "b")
    rows = todo.join(found, F.col("blob") == F.col("b"), "left").select("blob", "rules", F.coalesce("found", F.array().cast(found.schema["found"].dataType)).alias("found"))
    rows.write.mode("append").parquet(ledger)
    return heads


def blob_hits(heads: DataFrame, ledger: DataFrame, rules=RULES) -> DataFrame:
    """(blob, spans, paths): all spans under these rules of each blob of heads that has any, by start, then kind, and how many paths it has."""
    own = F.filter("found", lambda x: x["rule"].isin([r.id for r in rules]))
    spans = ledger.select("blob", own.alias("found")).where(F.size("found") > 0)
    spans = spans.groupBy("blob").agg(F.array_distinct(F.flatten(F.collect_list("found"))).alias("found"))
    spans = spans.select(F.col("blob").alias("b"), F.sort_array(F.flatten("found.spans")).alias("spans"))
    paths = heads.groupBy("blob").agg(F.count("*").alias("paths"))
    return written(paths.join(spans, F.col("blob") == F.col("b")).select("blob", "spans", "paths"), "hits")


def findings_by_path(heads: DataFrame, hits: DataFrame) -> DataFrame:
    """(path, blob, spans): the spans of each path's blob. Blobs without a find keep their paths."""
    return joined(heads, "blob", hits, "paths", heads.count(), "left").select("path", "blob", F.coalesce("spans", F.array().cast(SPAN)).alias("spans"))


def shown(spans: Column, rules=RULES) -> Column:
    names = F.array(*[F.lit(r.kind) for r in rules])
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.element_at(names, s["kind"] + 1), s["start"], s["end"])), ",")


def secret_scan(docs: DataFrame, path: str = "doc_id", text: str = "text", ledger: str | None = None, rules=RULES, **options) -> DataFrame:
    """(path, blob, spans): findings of every path under `rules`, from the ledger at this path (a new one if none is named) as this run leaves it."""
    ledger = ledger or shared_path(docs.sparkSession, "ledger")
    heads = update(docs, ledger, path, text, rules, **options)
    return findings_by_path(heads, blob_hits(heads, read_ledger(docs.sparkSession, ledger), rules))


def masked(text: Column, spans: Column, rules=RULES) -> Column:
    """The text with each span, or run of overlapping spans, replaced by the name of its first kind."""
    names = F.array(*[F.lit(f"[{r.kind.upper()}]") for r in rules])
    start = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))

    def step(state: Column, span: Column) -> Column:
        fresh = span["start"] >= state["at"]
        gap = F.when(fresh, F.concat(F.substring(text, state["at"] + 1, span["start"] - state["at"]), F.element_at(names, span["kind"] + 1))).otherwise(F.lit(""))
        return F.struct(F.greatest(state["at"], span["end"]).alias("at"), F.concat(state["out"], gap).alias("out"))

    return F.aggregate(spans, start, step, lambda s: F.concat(s["out"], F.substring(text, s["at"] + 1, F.char_length(text))))


def sifted(rows: DataFrame, key: str, keys: DataFrame, most: int = 1 << 24) -> tuple[DataFrame, DataFrame]:
    """(rows whose key may be one of these keys, the rest of rows), by a filter that lets all these keys pass, and some 6 % of others.

    It has some 16 bits a key, 2 MB at most as words of 64 bits, which are broadcast; its size changes which rows are moved, not the result. keys: a written table with column key.
    """
    bits = min(most, max(64, 1 << (16 * keys.count()).bit_length()))
    # longer than any name in rows
    at, word, held = (("_" * max(map(len, rows.columns))) + name for name in ("at", "word", "held"))
    place = F.pmod(F.xxhash64(key), F.lit(bits)).alias(at)
    words = keys.select(place).groupBy(F.shiftright(at, 6).alias(word)).agg(F.bit_or(F.expr(f"shiftleft(1L, cast({at} & 63 as int))")).alias(held))
    met = rows.select("*", place).join(F.broadcast(words), F.shiftright(at, 6) == F.col(word), "left")
    passes = F.coalesce(F.expr(f"shiftright({held}, cast({at} & 63 as int)) & 1 = 1"), F.lit(False))
    return met.where(passes).select(*rows.columns), met.where(~passes).select(*rows.columns)


def redacted(docs: DataFrame, path: str = "doc_id", text: str = "text", ledger: str | None = None, rules=RULES, **options) -> DataFrame:
    """The rows of docs, all columns, with secrets masked; a column n_chars follows the text."""
    ledger = ledger or shared_path(docs.sparkSession, "ledger")
    heads = update(docs, ledger, path, text, rules, **options)
    hits = blob_hits(heads, read_ledger(docs.sparkSession, ledger), rules).select(F.col("blob").alias("_blob"), F.col("spans").alias("_spans"), F.col("paths").alias("_paths"))
    body = F.coalesce(F.col(text), F.lit(""))
    # texts that surely hold no find are not moved to meet the hits
    some, rest = sifted(docs.withColumn("_blob", F.sha2(body, 256)), "_blob", hits)
    out = joined(some, "_blob", hits, "_paths", hits.agg(F.sum("_paths")).first()[0] or 0, "left")
    changed = F.when(F.col("_spans").isNull(), F.col(text)).otherwise(masked(body, F.col("_spans"), rules))
    out = out.withColumn(text, changed)
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(F.col("_spans").isNull(), F.col("n_chars")).otherwise(F.char_length(text).cast(docs.schema["n_chars"].dataType)))
    return out.select(*docs.columns).unionByName(rest.select(*docs.columns))


def digest(found: DataFrame) -> DataFrame:
    base = F.filter("spans", lambda s: s["kind"] < len(BASE_RULES))
    count = lambda k: F.size(F.filter("spans", lambda s: s["kind"] == k)).cast("long")
    return found.select(
        F.col("path").alias("doc_id"),
        count(0).alias("n_assign"),
        count(1).alias("n_access"),
        count(2).alias("n_hex"),
        F.sha2(shown(base), 256).alias("base_sha256"),
        shown(F.col("spans")).alias("spans"),
    )


def op2_secret_scan(spark, sf_dir: str) -> DataFrame:
    return digest(secret_scan(table(spark, sf_dir, "documents")))


def _oracle() -> str:
    """The same spans in SQL: what lies between matches and the matches, summed in turn."""
    parts = []
    for k, r in enumerate(RULES):
        p = r.pattern.replace("'", "''")
        parts.append(
            f"select doc_id, {k} as kind, '{r.kind}' as name, coalesce(sum(length(gap) + length(hit)) over (partition by row order by i rows between unbounded preceding and 1 preceding), 0) + length(gap) as start, length(hit) as len"
            f"{', length(secret) as slen' if r.secret else ', length(hit) as slen'}, {r.least} as least, row from ("
            f"select doc_id, row, unnest(range(1, len(hits) + 1)) as i, unnest(hits) as hit, unnest(secrets) as secret, unnest(gaps[1:len(hits)]) as gap from ("
            f"select doc_id, row, regexp_extract_all(t, '{p}') as hits, regexp_extract_all(t, '{p}', {r.secret}) as secrets, regexp_split_to_array(t, '{p}') as gaps from d) where len(hits) > 0)"
        )
    union = " union all ".join(parts)
    return (
        f"with d as (select doc_id, coalesce(text, '') as t, row_number() over () as row from documents), f as ({union}), "
        "g as (select row, kind, start, name || ':' || start || ':' || (start + len) as span from f where slen >= least), "
        "h as (select row, count(*) filter (kind = 0) as a, count(*) filter (kind = 1) as b, count(*) filter (kind = 2) as c, string_agg(span, ',' order by start, kind) filter (kind < 3) as base, string_agg(span, ',' order by start, kind) as spans from g group by row) "
        "select doc_id, coalesce(a, 0)::bigint as n_assign, coalesce(b, 0)::bigint as n_access, coalesce(c, 0)::bigint as n_hex, sha256(coalesce(base, '')) as base_sha256, coalesce(spans, '') as spans from d left join h using (row)"
    )


QUERIES = {"op2_secret_scan": op2_secret_scan}
ORACLES = {"op2_secret_scan": _oracle()}
