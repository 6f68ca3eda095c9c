"""Language identification by Bayesian evidence fusion.

Four pieces of evidence are added as log-likelihoods: the text (character trigrams), the declared markup language, the
address suffix, and the host's prior. The markup and suffix tables and the priors are estimated from the text posteriors
of all rows by grouped aggregation. A host's prior is smoothed towards its suffix's, and that towards the whole table's,
so a host of few rows leans on its parent.

Defined cases: a null or empty text, or one without letters, has no trigrams and its text likelihoods are all 0; such a
row is told by what its page declares, or not at all. A null host, suffix or declaration is no evidence. Ties go to the
language first by name. Repeated rows each have their row and count each in the estimates. Rows of a null or repeated id
take what the pages say of their id, if any. Without labelled rows, without rows or without a language column no language
is known and every row is ``UNKNOWN``. Very long texts are read whole. Further columns are ignored, or kept as they are
where a table is filtered.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from goodcrawl.llm.common import bounded, documents, numbered, scratch, settled, ship, stored, without

#: Labelled rows that the trigram tables are fitted on, at most: those of least hashed id.
SAMPLE_ROWS = 2000
#: Character classes, log2: the frequent letters of the sample have their own, all others share the last.
CLASS_BITS = 6
#: Trigrams overlap, so a text counts as this share of its trigrams.
INDEPENDENT = 1 / 3
#: Rows a parent's prior counts as.
STRENGTH = 20.0
#: A language is taken if its posterior reaches this.
SURE = 0.5
#: The language of a row that no language is taken for.
UNKNOWN = "und"


class TrigramModel:
    """Log-likelihood of letter trigrams for each language; words are padded by a blank, digits and signs are blanks."""

    def __init__(self, languages: list[str], letters: dict[str, int], table: np.ndarray):
        self.languages, self.table = languages, table
        self.letters = letters
        self.classes = np.zeros(0x250, np.uint16)
        for code in range(len(self.classes)):
            self.classes[code] = self._class(chr(code).lower()[:1])

    def _class(self, c: str) -> int:
        return self.letters.get(c, (1 << CLASS_BITS) - 1) if c.isalpha() else 0

    def codes(self, text: str) -> np.ndarray:
        points = np.frombuffer(text.encode("utf-32-le", "replace"), np.uint32)
        if len(points) and points.max() >= len(self.classes):
            far = points >= len(self.classes)
            kinds, back = np.unique(points[far], return_inverse=True)
            out = np.zeros(len(points), np.uint16)
            out[~far] = self.classes[points[~far]]
            out[far] = np.array([self._class(chr(c).lower()[:1]) for c in kinds], np.uint16)[back]
        else:
            out = self.classes[points]
        out = np.concatenate([[0], out, [0]]).astype(np.uint32)
        out = out[np.concatenate([[True], (out[1:] != 0) | (out[:-1] != 0)])]  # runs of blanks count as one
        return (out[:-2] << (2 * CLASS_BITS)) | (out[1:-1] << CLASS_BITS) | out[2:] if len(out) > 2 else out[:0]

    def score(self, text: str) -> tuple[np.ndarray, int]:
        codes = self.codes(text)
        return self.table[codes].sum(axis=0, dtype=np.float64) * INDEPENDENT, len(codes)


def fit_trigrams(rows: list[tuple[str, str]], alpha: float = 0.05) -> TrigramModel:
    """rows: (text, language)."""
    languages = sorted({lang for _, lang in rows})
    seen: dict[str, int] = {}
    for text, _ in rows:
        for c in text.lower():
            if c.isalpha():
                seen[c] = seen.get(c, 0) + 1
    top = sorted(seen, key=lambda c: (-seen[c], c))[: (1 << CLASS_BITS) - 2]
    model = TrigramModel(languages, {c: i + 1 for i, c in enumerate(top)}, np.zeros((1, max(1, len(languages))), np.float32))
    counts = np.full((1 << (3 * CLASS_BITS), len(languages)), alpha)
    for text, lang in rows:
        counts[:, languages.index(lang)] += np.bincount(model.codes(text), minlength=len(counts))
    model.table = np.log(counts / counts.sum(axis=0)).astype(np.float32)
    return model


def fit_on(docs: DataFrame, sample_rows: int = SAMPLE_ROWS, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> TrigramModel:
    """Fit on at most ``sample_rows`` labelled rows, of as many ids of ``docs`` at most; rows without label, text or id take no part.

    Ids of least hash come first, then rows of least hash, so copies of one id can't flood the driver.
    """
    if lang_col not in docs.columns:
        return fit_trigrams([])
    rows = docs.where(docs[lang_col].isNotNull() & docs[text_col].isNotNull() & docs[id_col].isNotNull()).select(docs[id_col].alias("i"), docs[text_col].alias("t"), docs[lang_col].alias("l"))
    chosen = rows.select("i").distinct().orderBy(F.xxhash64("i"), "i").limit(sample_rows)  # ids first: texts of others aren't sent
    picked = rows.join(F.broadcast(chosen), "i", "left_semi").orderBy(F.xxhash64("i", "t", "l"), "i").limit(sample_rows).select("t", "l").collect()
    return fit_trigrams(sorted((r.t, r.l) for r in picked))


def text_likelihoods(docs: DataFrame, model: TrigramModel, text: str = "text") -> DataFrame:
    """``docs`` with ``loglik`` (array in the order of model.languages) and ``trigrams``; a text without letters has 0 trigrams."""
    ship(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(model)
    k, at = len(model.languages), docs.columns.index(text)

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shared.value
        for batch in batches:
            found = [own.score(t.as_py() or "") for t in batch.column(at)]
            flat = pa.array(np.array([x for x, _ in found]).reshape(-1) if found else np.zeros(0), pa.float64())
            likes = pa.ListArray.from_arrays(pa.array(np.arange(len(found) + 1) * k, pa.int32()), flat)
            keep = [i for i in range(batch.num_columns) if i != at]
            yield pa.RecordBatch.from_arrays([*[batch.column(i) for i in keep], likes, pa.array([n for _, n in found], pa.int64())], [*[batch.schema.names[i] for i in keep], "loglik", "trigrams"])

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields if f.name != text)
    return docs.mapInArrow(score, f"{fields}, loglik array<double>, trigrams long")


def _posterior(log: Column) -> Column:
    top = F.array_max(log)
    e = F.transform(log, lambda x: F.exp(x - top))
    return F.transform(e, lambda x: x / F.aggregate(e, F.lit(0.0), lambda a, b: a + b))


def _add(*parts: Column) -> Column:
    out = parts[0]
    for p in parts[1:]:
        out = F.zip_with(out, p, lambda a, b: a + b)
    return out


def _soft_counts(rows: DataFrame, keys: list[str], k: int) -> DataFrame:
    return rows.groupBy(*keys).agg(F.array(*[F.sum(F.col("post")[i]) for i in range(k)]).alias("n"))


def fuse(rows: DataFrame, languages: list[str], strength: float = STRENGTH) -> DataFrame:
    """rows: doc key columns, loglik, trigrams, host, suffix, declared -> and posterior (array), lang, confidence.

    A null host, suffix or declaration is no evidence: it adds nothing. Rows without trigrams and other evidence get the
    whole table's prior. Ties go to the language first by name. Without languages
    there is no posterior and the language is null.
    """
    k = len(languages)
    if not k:
        return rows.withColumns({"posterior": F.expr("CAST(array() AS ARRAY<DOUBLE>)"), "lang": F.lit(None).cast("string"), "confidence": F.lit(None).cast("double")})
    flat = F.array(*[F.lit(0.0)] * k)
    rows = rows.withColumn("post", _posterior(F.col("loglik")))
    known = rows.where("trigrams > 0")
    norm = lambda a: F.transform(a, lambda x: x / F.aggregate(a, F.lit(0.0), lambda s, y: s + y))
    first = _soft_counts(known, [], k).first()
    whole = F.array(*[F.lit((x or 0.0) + 1.0) for x in (first.n if first else [0.0] * k)])
    whole = norm(whole)
    shrink = lambda n, parent: F.transform(F.zip_with(n, parent, lambda a, b: a + strength * b), lambda x: x / (F.aggregate(n, F.lit(0.0), lambda s, y: s + y) + strength))
    suffixes = stored(_soft_counts(known.where("suffix IS NOT NULL"), ["suffix"], k).select("suffix", shrink(F.col("n"), whole).alias("p1")), "lang-suffixes")
    hosts = _soft_counts(known.where("host IS NOT NULL"), ["host", "suffix"], k).join(bounded(suffixes), "suffix", "left")
    hosts = stored(hosts.select("host", F.col("suffix").alias("_sx"), shrink(F.col("n"), F.coalesce("p1", whole)).alias("p2")), "lang-hosts")
    # P(declared | language): a row for each declared value
    declared = stored(_soft_counts(known.where("declared IS NOT NULL"), ["declared"], k), "lang-declared")
    kinds = declared.count()
    sums = declared.agg(*[F.sum(F.col("n")[i]) for i in range(k)]).first()
    of_all = F.array(*[F.lit(float(x or 0.0)) for x in sums])
    declared = declared.select("declared", F.zip_with("n", of_all, lambda a, b: F.log((a + 0.5) / (b + 0.5 * kinds))).alias("d"))
    # the three tables have a row for each value; one that has few is broadcast, so a frequent value gathers no rows
    hosts = bounded(hosts)
    out = rows.join(hosts, (rows["host"] == hosts["host"]) & rows["suffix"].eqNullSafe(hosts["_sx"]), "left").drop(hosts["host"]).drop("_sx")
    out = out.join(bounded(suffixes), "suffix", "left").join(bounded(declared), "declared", "left")
    prior = F.transform(F.coalesce("p2", "p1", whole), lambda x: F.log(F.greatest(x, F.lit(1e-9))))
    out = out.withColumn("posterior", _posterior(_add(F.col("loglik"), prior, F.coalesce("d", flat))))
    names = F.array(*[F.lit(x) for x in languages])
    best = F.array_position("posterior", F.array_max("posterior")).cast("int")
    return out.drop("post", "p1", "p2", "d").withColumns({"lang": F.element_at(names, best), "confidence": F.array_max("posterior")})


def host_suffix(host: Column) -> Column:
    """The last label of a host name; null if it has none."""
    return F.nullif(F.regexp_extract(F.lower(host), r"\.([a-z]{2,})$", 1), F.lit(""))


def page_evidence(pages: DataFrame) -> DataFrame:
    """What web pages say of the document their address names: doc_id, declared, suffix; of each the least page that has one speaks."""
    rows = pages.select(F.expr("try_cast(nullif(regexp_extract(url, '^[a-z]+://[^/]+/[^/]*/([0-9]+)', 1), '') AS BIGINT)").alias("doc_id"), "page_id", F.lower(F.nullif(F.regexp_extract("html", r"(?i)<html[^>]*\blang\s*=\s*[\"']?([a-z]+)", 1), F.lit(""))).alias("declared"), host_suffix(F.regexp_extract("url", r"^[a-z]+://([^/:?#]+)", 1)).alias("suffix"))
    return rows.where("doc_id IS NOT NULL").groupBy("doc_id").agg(*[F.min(F.when(F.col(c).isNotNull(), F.struct("page_id", c)))[c].alias(c) for c in ("declared", "suffix")])


def told(sure: float = SURE) -> Column:
    """Whether a fused row's language is told: its own text or page says something of it, and its posterior reaches ``sure``."""
    return F.coalesce(((F.col("trigrams") > 0) | F.col("declared").isNotNull()) & (F.col("confidence") >= sure), F.lit(False))


def op10_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A row for each document: doc_id, lang, confidence, kept, text_lang (by text alone), trigrams."""
    docs = documents(spark, sf_dir)
    model = fit_on(docs)
    with scratch() as own:
        liked = stored(text_likelihoods(docs.select("doc_id", "text", F.col("source").alias("host")), model), "lang")
        rows = liked.join(page_evidence(spark.read.parquet(f"{sf_dir}/pages.parquet")), "doc_id", "left")
        names = F.array(*[F.lit(x) for x in [*model.languages, UNKNOWN]])
        best = F.array_position("loglik", F.array_max("loglik")).cast("int") if model.languages else F.lit(1)
        out = fuse(rows, model.languages)
        text_lang = F.when(F.col("trigrams") > 0, F.element_at(names, best)).otherwise(UNKNOWN)
        out = out.select("doc_id", F.when(told(), F.col("lang")).otherwise(UNKNOWN).alias("lang"), "confidence", told().alias("kept"), text_lang.alias("text_lang"), "trigrams")
        return settled(out, "lang-result", own)


def keep_identified(docs: DataFrame, model: TrigramModel | None = None, text_col: str = "text", host_col: str = "source", sure: float = SURE, evidence: DataFrame | None = None, id_col: str = "doc_id") -> DataFrame:
    """``docs`` without the rows whose language can't be told: by their text or their page, no language reaches ``sure``.

    evidence: doc_id, declared, suffix, a row for each document that pages tell of; none without it.

    Null, empty and blank texts go. The declared ``lang`` column is left as it is. Without labelled rows everything goes
    but nothing fails.
    """
    model = model or fit_on(docs)
    if not model.languages:
        return docs.limit(0)
    rows = numbered(docs, {"row": F.struct(*[docs[c] for c in docs.columns])}, "lang-rows")
    narrow = rows.select("rid", F.col(f"row.`{id_col}`").cast("long").alias("doc_id"), F.col(f"row.`{text_col}`").alias("text"), F.col(f"row.`{host_col}`").alias("host"), F.coalesce(F.col(f"row.`{text_col}`").rlike(r"\S"), F.lit(False)).alias("written"))
    liked = stored(text_likelihoods(narrow, model), "lang")
    if evidence is None:
        liked = liked.withColumns({"declared": F.lit(None).cast("string"), "suffix": F.lit(None).cast("string")})
    else:
        liked = liked.join(bounded(stored(evidence, "lang-pages")), "doc_id", "left")
    scored = fuse(liked, model.languages)
    gone = stored(scored.where(~(F.col("written") & told(sure))).select("rid"), "lang-gone")
    return without(rows, gone).select("row.*")
