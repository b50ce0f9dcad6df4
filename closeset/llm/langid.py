"""Language identification by Bayesian fusion of evidence.

The text gives log likelihoods of hashed byte trigrams and words per language, and under noise (all features alike); a
declared language, the suffix of an address and the host's prior are further, independent evidence. Host priors are smoothed towards the suffix's
and those towards all rows', and come from one grouped aggregation of text posteriors over all rows.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from closeset.llm.common import fresh, hash_words, materialize, pieces, scan_words, small_batches, text_buffers

#: Hash buckets of each kind of feature; training documents per language at most (by a hash); weight of a text's
#: likelihood per feature (features are not independent); pseudo-counts of the priors; trust in a declaration.
BUCKETS, SAMPLE, TEMPER, HOST_PSEUDO, SUFFIX_PSEUDO, DECLARED = 1 << 15, 1500, 0.05, 50.0, 50.0, 0.9
#: A row is rejected under this posterior, and where its text gives fewer letters than this.
LEAST_POSTERIOR, LEAST_LETTERS = 0.5, 2
#: Languages with a class of their own, at most (a quarter of a megabyte each); the texts of all others train one class.
LANGUAGES, OTHER = 256, "other"
#: Fixed: address suffixes that speak for a language.
SUFFIX_LANGUAGE = {"de": "de", "at": "de", "fr": "fr", "es": "es", "mx": "es", "ar": "es", "uk": "en", "us": "en", "au": "en", "ie": "en", "it": "it", "pt": "pt", "br": "pt", "nl": "nl", "pl": "pl"}


def features(col):
    """Yields (first row, row of each feature, bucket of each feature, letters by row): byte trigrams of words in
    [0, BUCKETS), whole words in [BUCKETS, 2 * BUCKETS). Bytes that are no letters count as spaces."""
    raw_all, off_all = text_buffers(col)
    fold = np.full(256, 32, np.uint8)
    fold[65:91] = np.arange(97, 123)
    fold[97:123] = np.arange(97, 123)
    fold[128:] = np.arange(128, 256)
    for i, j in pieces(col, 1 << 17):
        off = off_all[i : j + 1] - off_all[i]
        raw = fold[raw_all[off_all[i] : off_all[j]]]
        letters = np.add.reduceat(np.append(raw != 32, False).astype(np.int64), off[:-1]) * (np.diff(off) > 0) if len(raw) else np.zeros(j - i, np.int64)
        raw, starts, ends, woff = scan_words(raw, off, lower=False)
        rows = np.repeat(np.arange(j - i), np.diff(woff))
        words = BUCKETS + (hash_words(raw, starts, ends) % np.uint64(BUCKETS)).astype(np.int64)
        padded = np.concatenate([raw, np.full(2, 32, np.uint8)]).astype(np.uint32)
        at = np.flatnonzero((padded[:-2] != 32) & (padded[1:-1] != 32))
        tri_rows = np.searchsorted(off, at, "right") - 1
        end = off[tri_rows + 1]
        at, tri_rows, end = (x[at + 1 < end] for x in (at, tri_rows, end))  # none runs into the next row
        tri = (padded[at] << 16) | (padded[at + 1] << 8) | np.where(at + 2 < end, padded[at + 2], 32).astype(np.uint32)
        tri_bucket = ((tri * np.uint32(2654435761)) >> np.uint32(17)).astype(np.int64)
        yield i, np.concatenate([tri_rows, rows]), np.concatenate([tri_bucket, words]), letters


def train(docs: DataFrame, text: str, language: str, sample: int = SAMPLE) -> dict:
    """Languages (ascending, OTHER last if there are more than LANGUAGES) and log likelihoods by bucket, from a bounded
    sample of rows with a language.

    About `sample` different texts of each language with equal chances by a hash of the text; repeats of a text under one
    language count once. Null or blank texts and languages train nothing; without any there are no languages.
    """
    rows = docs.select(F.col(text).cast("string").alias("t"), F.col(language).cast("string").alias("l")).where("t is not null and l is not null and l <> ''")
    found = rows.groupBy("l").count().orderBy(F.desc("count"), "l").limit(LANGUAGES + 1).toPandas()
    sizes = dict(zip(found["l"][:LANGUAGES], found["count"][:LANGUAGES]))
    langs = sorted(sizes)
    if not langs:
        return {"langs": [], "table": np.zeros((2 * BUCKETS, 1), np.float32)}
    if len(found) > LANGUAGES:
        rows = rows.withColumn("l", F.when(F.col("l").isin(langs), F.col("l")).otherwise(OTHER))
        sizes[OTHER] = rows.where(F.col("l") == OTHER).count()
        langs = [x for x in langs if x != OTHER] + [OTHER]
    share = F.create_map(*[x for n in langs for x in (F.lit(n), F.lit(int(min(1.0, sample / sizes[n]) * (1 << 30))))])
    number = F.create_map(*[x for i, n in enumerate(langs) for x in (F.lit(n), F.lit(i))])
    some = rows.where(F.pmod(F.xxhash64("t"), F.lit(1 << 30)) <= share[F.col("l")]).select("t", number[F.col("l")].alias("n")).distinct()

    def count(batches):
        total = np.zeros((len(langs), 2 * BUCKETS), np.int64)
        for batch in batches:
            lang = batch.column(1).to_numpy(zero_copy_only=False)
            for i, rows, bucket, _ in features(batch.column(0)):
                np.add.at(total, (lang[i + rows], bucket), 1)
        for n in range(len(langs)):
            at = np.flatnonzero(total[n])
            if len(at):
                yield pa.record_batch([pa.array(np.full(len(at), n, np.int32)), pa.array(at), pa.array(total[n, at])], names=["n", "b", "c"])

    got = some.mapInArrow(count, "n int, b long, c long").groupBy("n", "b").agg(F.sum("c").alias("c")).toPandas()
    table = np.zeros((len(langs), 2 * BUCKETS))
    table[got["n"], got["b"]] = got["c"]
    return {"langs": langs, "table": likelihoods(table)}


def likelihoods(counts: np.ndarray) -> np.ndarray:
    """Log probabilities (bucket, language and at last noise) of both kinds of feature, smoothed by half a count and
    centred on the mean of the languages, so that a feature unknown to all tells no language from another."""
    out = np.empty((len(counts) + 1, counts.shape[1]))
    for part in (slice(0, BUCKETS), slice(BUCKETS, 2 * BUCKETS)):
        c = counts[:, part] + 0.5
        out[:-1, part] = np.log(c / c.sum(axis=1, keepdims=True))
        unknown = counts[:, part].sum(axis=0) == 0
        out[:-1, part][:, unknown] = out[:-1, part][:, unknown].mean(axis=0)
    out[-1] = -np.log(BUCKETS)
    out -= out[:-1].mean(axis=0, keepdims=True)
    return np.ascontiguousarray(out.T.astype(np.float32))


def text_evidence(model: dict, spark):
    """A pandas UDF: text -> [letters, log likelihood of each language and of noise, tempered]; rows keep their other columns in the JVM."""
    shared = spark.sparkContext.broadcast(model)

    @F.pandas_udf("array<double>")
    def evidence(text: pd.Series) -> pd.Series:
        table = shared.value["table"]
        n = table.shape[1]
        out = []
        for _, rows, bucket, letters in features(pa.array(text, pa.string(), from_pandas=True)):
            ll = np.stack([np.bincount(rows, weights=table[bucket, k], minlength=len(letters)) for k in range(n)], axis=1)
            out += np.round(np.concatenate([letters[:, None], TEMPER * ll], axis=1), 6).tolist()
        return pd.Series(out, index=text.index)

    return evidence.asNondeterministic()  # so that no filter is pushed below it and makes it run twice


def _softmax(logs: Column) -> Column:
    top = F.array_max(logs)
    return F.transform(F.array(top), lambda m: F.transform(logs, lambda x: F.exp(x - m)))[0]


def _normal(p: Column) -> Column:
    return F.transform(F.array(F.aggregate(p, F.lit(0.0), lambda a, b: a + b)), lambda s: F.transform(p, lambda x: x / s))[0]


def host_priors(rows: DataFrame, n: int) -> DataFrame:
    """rows(h, s, p array) -> h, s, prior array: sums of posteriors by host, smoothed towards the suffix's, those towards all."""
    sums = lambda f: [f(k).alias(f"c{k}") for k in range(n)]
    fixed = [F.round(F.col("p")[k] * 1_000_000).cast("long").alias(f"p{k}") for k in range(n)]  # integers: one result in any order
    hosts = materialize(rows.select("h", "s", *fixed).groupBy("h", "s").agg(*sums(lambda k: F.sum(f"p{k}"))), "hosts")
    suffixes = materialize(hosts.groupBy("s").agg(*sums(lambda k: F.sum(f"c{k}"))), "suffixes")
    total = suffixes.agg(*sums(lambda k: F.sum(f"c{k}"))).first()
    everything = [(total[k] or 0) / 1e6 + 1.0 for k in range(n)]
    base = [x / sum(everything) for x in everything]

    def smooth(table: DataFrame, keys: list[str], parent: list[Column], pseudo: float, name: str) -> DataFrame:
        size = sum((F.col(f"c{k}") for k in range(n)), F.lit(0)) / 1e6
        return table.select(*keys, F.array(*[(F.col(f"c{k}") / 1e6 + pseudo * parent[k]) / (size + pseudo) for k in range(n)]).alias(name))

    above = smooth(suffixes, ["s"], [F.lit(x) for x in base], SUFFIX_PSEUDO, "above")
    return smooth(hosts.join(above, "s"), ["h", "s"], [F.col("above")[k] for k in range(n)], HOST_PSEUDO, "prior")


def identify(rows: DataFrame, model: dict, text: str, declared: str | None = None, suffix: Column | None = None, host: Column | None = None) -> DataFrame:
    """rows with a struct `__lid` of language, posterior, letters, accepted.

    Null or blank text, text of fewer than LEAST_LETTERS letters, and text that noise explains better than any language
    have no language ('und') and are rejected; so is a row whose best language has a posterior under LEAST_POSTERIOR.
    Ties go to the first language. A null or
    unknown declaration, suffix or host is no evidence (null hosts share the prior of a host ''). Repeated rows
    count each in the priors and are judged alike. Without any language to learn from, all rows are 'und'.
    """
    small_batches(rows.sparkSession)
    langs, n = model["langs"], len(model["langs"])
    lid, ev, h, s, p, ph, ps = fresh(rows, "__lid", "__ev", "__h", "__s", "__p", "__ph", "__ps")
    if not n:
        return rows.withColumn(lid, F.struct(F.lit("und").alias("language"), F.lit(0.0).alias("posterior"), F.lit(0).cast("long").alias("letters"), F.lit(False).alias("accepted")))
    at = F.create_map(*[x for i, l in enumerate(langs) for x in (F.lit(l), F.lit(i))])
    suffix = F.coalesce(suffix, F.lit("")) if suffix is not None else F.lit("")
    host = F.coalesce(host, F.lit("")) if host is not None else F.lit("")
    evidence = text_evidence(model, rows.sparkSession)
    known = rows.withColumns({h: host, s: suffix}).withColumn(ev, evidence(F.col(text).cast("string")))
    speaks = (F.col(ev)[0] >= LEAST_LETTERS) & (F.array_max(F.slice(ev, 2, n)) > F.col(ev)[n + 1])
    priors = host_priors(known.where(speaks).select(F.col(h).alias("h"), F.col(s).alias("s"), _normal(_softmax(F.slice(ev, 2, n))).alias("p")), n)
    priors = materialize(priors.select(F.col("h").alias(ph), F.col("s").alias(ps), F.col("prior").alias(p)), "priors")
    most = 1_000_000 // n  # of n numbers each: eight megabytes
    few = priors.limit(most + 1).count() <= most
    known = known.join(F.broadcast(priors) if few else priors, (F.col(h) == F.col(ph)) & (F.col(s) == F.col(ps)), "left").drop(ph, ps)
    hit, miss = float(np.log(DECLARED)), float(np.log((1 - DECLARED) / max(1, n - 1)))
    said = lambda k, what: F.when(what.isNull(), 0.0).when(what == k, hit).otherwise(miss)
    told = at[F.lower(F.split(F.col(declared).cast("string"), "[-_]")[0])] if declared else F.lit(None).cast("int")
    of_suffix = F.create_map(*[x for a, l in SUFFIX_LANGUAGE.items() if l in langs for x in (F.lit(a), F.lit(langs.index(l)))]) if any(l in langs for l in SUFFIX_LANGUAGE.values()) else None
    tld = of_suffix[F.substring_index(s, ".", -1)] if of_suffix is not None else F.lit(None).cast("int")
    logs = F.array(*[F.col(ev)[k + 1] + F.log(F.coalesce(F.col(p)[k], F.lit(1.0 / n))) + said(k, told) + 0.5 * said(k, tld) for k in range(n)])
    post = fresh(known, "__post")[0]
    known = known.withColumn(post, _normal(_softmax(logs)))
    best = F.array_max(post)
    language = F.when(~speaks, "und").otherwise(F.array(*[F.lit(l) for l in langs])[F.array_position(F.col(post), best).cast("int") - 1])
    known = known.withColumn(lid, F.struct(language.alias("language"), F.round(best, 6).alias("posterior"), F.col(ev)[0].cast("long").alias("letters"), (speaks & (best >= LEAST_POSTERIOR)).alias("accepted")))
    return known.select(*[F.col(f"`{c}`") for c in rows.columns], lid)


def identify_documents(docs: DataFrame) -> DataFrame:
    """doc_id, language, posterior, letters, kept of every row of documents: text, declared language lang, host source.

    Nulls, empty texts, ties, repeats and tables without a language are as identify() and train() say; an empty table
    gives no rows; other columns are not read.
    """
    docs = docs.select("doc_id", "text", "lang", "source")
    out = identify(docs, train(docs, "text", "lang"), "text", "lang", None, F.col("source").cast("string"))
    return out.select("doc_id", "__lid.language", "__lid.posterior", "__lid.letters", F.col("__lid.accepted").alias("kept"))


def keep_identified(docs: DataFrame) -> DataFrame:
    """The rows of docs(text, lang, source, ...) whose language is told, repeats each; columns are those of docs, whatever
    their names. Nulls, empty and very long texts are as identify() says; an empty table stays empty."""
    model = train(docs, "text", "lang")
    out = identify(docs, model, "text", "lang", None, F.col("source").cast("string"))
    return out.where(F.col(out.columns[-1])["accepted"]).select(*[F.col(f"`{c}`") for c in docs.columns])


def page_rows(pages: DataFrame) -> DataFrame:
    """page_id, text (markup taken out), declared (the html tag's lang), host, suffix (the host's last label) of every row
    of pages(page_id, url, html). Null html has a null text; no html tag with a lang, a null declaration; a null url, or
    one without ://, a null or empty host and suffix."""
    host = F.regexp_extract(F.lower("url"), "://([^/?#:]*)", 1)
    text = F.regexp_replace(F.regexp_replace(F.col("html"), "(?is)<(script|style)\\b.*?</\\1>|<!--.*?-->", " "), "<[^>]*>|&[a-zA-Z#0-9]+;", " ")
    declared = F.nullif(F.regexp_extract("html", "(?i)<html[^>]*\\slang=[\"']?([A-Za-z]+)", 1), F.lit(""))
    return pages.select("page_id", text.alias("text"), declared.alias("declared"), host.alias("host"), F.substring_index(host, ".", -1).alias("suffix"))


def identify_pages(pages: DataFrame) -> DataFrame:
    """page_id, language, posterior, letters, kept of every row of pages(page_id, url, html) by text, markup language,
    address suffix and host. Nulls are as page_rows() and identify() say; an empty table gives no rows."""
    rows = page_rows(pages)
    out = identify(rows, train(rows, "text", "declared"), "text", "declared", F.col("suffix"), F.col("host"))
    return out.select("page_id", "__lid.language", "__lid.posterior", "__lid.letters", F.col("__lid.accepted").alias("kept"))
