"""Language identification by Bayesian fusion of evidence.

log P(language | all) = text likelihood + log P(declared language | language) + log P(address suffix |
language) + log P(language | host), up to a constant. The text likelihood comes from hashed byte trigrams;
how far declarations and suffixes can be trusted, and what each host writes, is counted over all rows
by grouped aggregation of what the text alone says. Priors are smoothed down a hierarchy: a host towards
its domain, a domain towards the whole corpus. Evidence that a row lacks (null) says nothing.

`und` stands for none of the known languages: its text likelihood is that of bytes which follow none.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import LOWER, flat, given_back, steps, stored, word_spans

#: Labelled rows that the trigram tables are fitted on, as expected by hash (fewer if there are fewer), in equal shares for each language.
SAMPLE_ROWS = 8_000
BUCKET_BITS, SMOOTHING = 15, 0.02
#: Trigrams overlap and so repeat one another's evidence: at most this many count, each for a third.
MOST_TRIGRAMS = 300
#: Pseudo-rows by which a parent's prior weighs in its children's.
PARENT_WEIGHT = 20.0
#: Numbers (hosts by languages) up to which hosts' priors are sent to all tasks (else a join).
BROADCAST_PRIORS = 3_200_000
UNKNOWN = "und"


def _buckets(data: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Buckets of the trigrams of each row, and their offsets; words with digits (numbers, keys) are no evidence."""
    if len(data) < 3:
        return np.empty(0, np.int64), np.zeros(len(at), np.int64)
    low = LOWER[data].astype(np.uint32)
    code = (low[:-2] << 16) | (low[1:-1] << 8) | low[2:]
    skip = np.zeros(len(data) + 1, np.int8)
    digits = np.flatnonzero((data >= 48) & (data < 58))
    if len(digits):
        starts, ends, _ = word_spans(data, at)
        words = np.unique(np.searchsorted(starts, digits, "right") - 1)
        skip[starts[words]] += 1
        skip[ends[words]] -= 1
    bad = np.cumsum(skip[:-1]) > 0
    keep = ~(bad[:-2] | bad[1:-1] | bad[2:])
    owner = np.repeat(np.arange(len(at) - 1), np.diff(at))
    keep &= owner[:-2] == owner[2:]
    offsets = np.concatenate([[0], np.cumsum(np.bincount(owner[:-2][keep], minlength=len(at) - 1))])
    return ((code[keep] * np.uint32(2654435761)) >> np.uint32(32 - BUCKET_BITS)).astype(np.int64), offsets


class TrigramModel:
    """log P(bucket | language), with a last column for text of no known language."""

    def __init__(self, languages: list[str], log: np.ndarray):
        self.languages, self.log = languages, log

    @classmethod
    def fit(cls, labelled: DataFrame, text_col: str, label_col: str, id_col: str) -> TrigramModel:
        named = labelled.select(primary(F.col(label_col)).alias("label"), F.col(text_col).cast("string").alias("text"), F.col(id_col).alias("id")).where("label is not null")
        sizes = named.groupBy("label").count().collect()  # one row a language
        languages = sorted(r["label"] for r in sizes)
        if not languages:
            return cls([], np.zeros((1 << BUCKET_BITS, 1)))
        share = {r["label"]: min(1.0, SAMPLE_ROWS / len(languages) / r["count"]) for r in sizes}
        limit = F.element_at(F.create_map(*(x for k, v in share.items() for x in (F.lit(k), F.lit(v)))), F.col("label"))
        drawn = named.where(F.pmod(F.xxhash64("id", F.lit(17)), F.lit(1 << 20)) < limit * (1 << 20)).select("label", "text")
        place = {x: k for k, x in enumerate(languages)}

        def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in steps(batches):
                buckets, offsets = _buckets(*flat(batch.column(1)))
                owner = np.repeat(np.array([place[x] for x in batch.column(0).to_pylist()], np.int64), np.diff(offsets))
                keys, n = np.unique(owner << BUCKET_BITS | buckets, return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array((keys >> BUCKET_BITS).astype(np.int32)), pa.array((keys & ((1 << BUCKET_BITS) - 1)).astype(np.int32)), pa.array(n.astype(np.int64))], names=["which", "bucket", "n"])

        rows = drawn.mapInArrow(lambda b: given_back(count(b)), "which int, bucket int, n long").groupBy("which", "bucket").agg(F.sum("n").alias("n")).toArrow()  # trigrams of the sample at most
        table = np.zeros((1 << BUCKET_BITS, len(languages)))
        table[rows.column("bucket").to_numpy(), rows.column("which").to_numpy()] = rows.column("n").to_numpy()
        chance = (table + SMOOTHING) / (table + SMOOTHING).sum(0)
        none = np.full((len(chance), 1), 1 / len(chance))
        return cls(languages, np.log(np.hstack([chance, none])))

    def likelihoods(self, texts: pa.Array) -> np.ndarray:
        """(rows, languages + 1): tempered log likelihoods."""
        buckets, offsets = _buckets(*flat(texts))
        n = np.diff(offsets)
        out = np.zeros((len(n), self.log.shape[1]))
        some = np.flatnonzero(n)
        if len(some):
            for k in range(self.log.shape[1]):
                out[some, k] = np.add.reduceat(self.log[buckets, k], offsets[:-1][some])
        return out * (np.minimum(n, MOST_TRIGRAMS) / np.maximum(n, 1) / 3)[:, None]


def primary(declared: Column) -> Column:
    """en-US -> en."""
    return F.nullif(F.lower(F.split(F.trim(declared.cast("string")), "[-_]")[0]), F.lit(""))


def identify(rows: DataFrame, model: TrigramModel, id_col: str, text: Column, declared: Column | None = None, suffix: Column | None = None, host: Column | None = None, least: float = 0.5) -> DataFrame:
    """One row per input row: id, digest (of the text), language, posterior, said (by the text alone), keep.

    A row is kept if its text has a letter and a known language has a posterior of `least` or more. Null
    and empty texts are `und` and not kept. Null evidence is left out. Ids may be null or repeat. Further
    columns are not read. An empty table gives an empty result; without labels all rows are `und`.
    """
    null = F.lit(None).cast("string")
    languages, n_lang = model.languages, len(model.languages)
    host = (host if host is not None else null).cast("string")
    whole = F.coalesce(text.cast("string"), F.lit(""))
    source = rows.select(F.col(id_col), F.xxhash64(whole).alias("digest"), primary(declared if declared is not None else null).alias("declared"), F.lower((suffix if suffix is not None else null).cast("string")).alias("suffix"), F.lower(host).alias("host"), whole.rlike(r"\p{L}").alias("letters"), whole.alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steps(batches, "text", 1 << 20):
            got = model.likelihoods(batch.column(6))
            best = np.where(got.any(1), got.argmax(1), n_lang)
            lists = pa.ListArray.from_arrays(pa.array(np.arange(len(got) + 1) * got.shape[1], pa.int32()), pa.array(got.ravel()))
            yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in range(6)), lists, pa.array(best.astype(np.int32))], names=[id_col, "digest", "declared", "suffix", "host", "letters", "loglik", "best"])

    kind = rows.schema[id_col].dataType.simpleString()
    seen = stored(source.mapInArrow(lambda b: given_back(run(b)), f"`{id_col}` {kind}, digest long, declared string, suffix string, host string, letters boolean, loglik array<double>, best int"), "language-evidence")
    known = seen.where(F.col("best") < n_lang)
    # (best, n) pairs of a group as the votes of all languages: tables are grouped by language, expressions do not grow with their number
    pairs = F.map_from_entries(F.collect_list(F.struct("best", F.col("n").cast("double"))))
    votes = F.transform(F.sequence(F.lit(0), F.lit(max(n_lang - 1, 0))), lambda k: F.coalesce(F.element_at(F.col("pairs"), k), F.lit(0.0)))
    counted = lambda df, *by: df.groupBy(*by, "best").agg(F.sum("n").alias("n"))

    # how each language is declared, and which suffixes it has: bounded tables of the values that name languages, others together
    named = lambda c: F.when(F.col(c).isin(*languages), F.col(c)).otherwise(F.when(F.col(c).isNotNull(), "*")) if n_lang else null
    trust = {}
    for c in ("declared", "suffix"):
        got = known.where(F.col(c).isNotNull()).groupBy(named(c).alias("v"), "best").count().collect()  # languages by languages at most
        counts = {v: np.zeros(n_lang) for v in [*languages, "*"]}
        for r in got:
            counts[r["v"]][r["best"]] = r["count"]
        total = sum(counts.values(), np.zeros(n_lang))
        # pseudo-rows: a value that names a language is its own four times in five
        guess = lambda v: np.array([0.8 if v == x else 0.2 / max(1, n_lang) for x in languages])
        trust[c] = {v: np.log((n + 10 * guess(v)) / (total + 10)).tolist() for v, n in counts.items()}

    # priors: all rows, then domains (the last two parts of a host), then hosts
    total = np.zeros(n_lang)
    for r in known.groupBy("best").count().collect():
        total[r["best"]] = r["count"]
    root = ((total + 1) / (total.sum() + n_lang)).tolist() if n_lang else []
    domain = F.when(F.col("host").isNotNull(), F.substring_index("host", ".", -2))
    by_host = known.where(F.col("host").isNotNull()).groupBy("host", "best").agg(F.count(F.lit(1)).alias("n")).withColumn("domain", domain)
    smooth = lambda n, parent: F.zip_with(n, parent, lambda a, p: (a + PARENT_WEIGHT * p) / (F.aggregate(n, F.lit(0.0), lambda s, x: s + x) + PARENT_WEIGHT))
    above = F.lit(root) if n_lang else F.array().cast("array<double>")
    if n_lang:
        domains = counted(by_host, "domain").groupBy("domain").agg(pairs.alias("pairs")).select("domain", smooth(votes, above).alias("parent"))
        each = by_host.groupBy("host", "domain").agg(pairs.alias("pairs")).select("host", "domain", votes.alias("n"))
        hosts = stored(each.join(domains, "domain").select("host", smooth(F.col("n"), F.col("parent")).alias("prior")), "language-hosts")
        few = hosts.count() * n_lang <= BROADCAST_PRIORS
        seen = seen.join(F.broadcast(hosts) if few else hosts, "host", "left")
    else:
        seen = seen.withColumn("prior", F.lit(None).cast("array<double>"))

    def table(c: str) -> Column:
        return F.coalesce(F.col(f"{c}_trust"), F.array_repeat(F.lit(0.0), n_lang))

    for c in ("declared", "suffix"):
        facts = rows.sparkSession.createDataFrame(list(trust[c].items()), f"{c}_value string, {c}_trust array<double>")  # languages by languages
        seen = seen.join(F.broadcast(facts), named(c) == F.col(f"{c}_value"), "left")
    said = F.zip_with(F.zip_with(table("declared"), table("suffix"), lambda a, b: a + b), F.transform(F.coalesce("prior", above), lambda p: F.log(p)), lambda a, b: a + b)
    # a row of no known language is declared at random and as rare as one row in a hundred
    none = F.lit(math.log(0.01)) + F.when(F.col("declared").isNotNull(), math.log(1 / (n_lang + 1))).otherwise(0.0) + F.when(F.col("suffix").isNotNull(), math.log(1 / (n_lang + 1))).otherwise(0.0)
    logs = F.zip_with("loglik", F.concat(said, F.array(none)), lambda a, b: a + b)
    got = seen.withColumn("logs", logs).withColumn("top", F.array_max("logs"))
    got = got.withColumn("mass", F.aggregate("logs", F.lit(0.0), lambda s, x: s + F.exp(x - F.col("top"))))
    names = F.array(*map(F.lit, [*languages, UNKNOWN]))
    empty = ~F.col("letters")
    language = F.when(empty, UNKNOWN).otherwise(F.element_at(names, F.array_position("logs", F.col("top")).cast("int")))
    posterior = F.when(empty, 1.0).otherwise(1 / F.col("mass"))
    out = got.select(id_col, "digest", language.alias("language"), posterior.alias("posterior"), F.element_at(names, F.col("best") + 1).alias("said"), "declared")
    return out.withColumn("keep", (F.col("language") != UNKNOWN) & (F.col("posterior") >= least))


def documents_language(spark: SparkSession, docs: DataFrame) -> DataFrame:
    """`documents` declare a language and name a source, which is their host; they have no address."""
    model = TrigramModel.fit(docs, "text", "lang", "doc_id")
    return identify(docs, model, "doc_id", F.col("text"), declared=F.col("lang"), host=F.col("source"))


def op10_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return documents_language(spark, spark.read.parquet(f"{sf_dir}/documents.parquet")).drop("digest")


def language_of_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same operator on `pages`: declared in the markup, the suffix from the address, hosts under their domains."""
    docs, pages = (spark.read.parquet(f"{sf_dir}/{x}.parquet") for x in ("documents", "pages"))
    model = TrigramModel.fit(docs, "text", "lang", "doc_id")
    html = F.coalesce("html", F.lit(""))
    # fixed patterns: element content that is not shown, then tags
    text = F.regexp_replace(html, r"(?is)<(script|style)\b.*?</\1>|<!--.*?-->|<[^>]*>", " ")
    declared = F.nullif(F.regexp_extract(html, r"(?i)<html[^>]*\blang=[\"']?([A-Za-z]+)", 1), F.lit(""))
    address = F.coalesce("url", F.lit(""))
    path = F.regexp_extract(address, r"^[a-z]+://[^/]+/([a-z]{2})(?:/|$)", 1)
    host = F.regexp_extract(address, r"^[a-z]+://([^/:?#]+)", 1)
    suffix = F.when(path != "", path).otherwise(F.nullif(F.substring_index(host, ".", -1), F.lit("")))
    return identify(pages, model, "page_id", text, declared=declared, suffix=suffix, host=F.nullif(host, F.lit(""))).drop("digest")
