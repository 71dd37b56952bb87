r"""Language identification by Bayesian fusion of evidence.

The posterior of a language combines four logarithms: a tempered text likelihood under byte-trigram models (smoothed
counts over all rows, grouped by declared language), the declared markup language with its reliability, the language
that the address suggests, and a prior of the host. Host priors are smoothed hierarchically: counts of a host lean on
its family (the host without its first label or trailing digits), those of a family on the whole table. All of them are
grouped aggregates; no host is gathered in one task.

The inventory is taken from the data: the languages that at least one in LEAST_SHARE rows declares, MOST_LANGUAGES at
most. Bytes fall into 64 classes (letters, two-byte letters, the rest), so a model has at most 64^3 entries for each
language: that bounds what the driver collects and sends out (about 1 MB a language).

Skew. A host of more than one in HOT_SHARE rows gets its prior by a broadcast of the fewer than HOT_SHARE priors of such
hosts; the rows of all others meet their priors by a shuffle of the host.

A row is rejected if it has no letters, if no language's model beats the background of independent byte classes, or if
the best posterior is below ``LEAST_POSTERIOR``.

Defined results. A null text is empty, and rejected. Null or unknown declared languages, hosts and addresses give no
evidence. Ties go to the first language of the inventory. Repeated rows get a row each. An empty table gives no rows.
Whole texts of any length are scored. Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from partflow.llm.common import Workspace, table

#: The inventory where no row declares a language.
LANGUAGES = ("de", "en", "es", "fr")
LEAST_SHARE = 1000
MOST_LANGUAGES = 64
HOT_SHARE = 1000
TEMPER = 0.25
SMOOTH = 0.5
RELIABLE_DECLARED = 0.9
RELIABLE_ADDRESS = 0.8
LEAN = 20.0
LEAST_POSTERIOR = 0.6
CLASSES = 64
#: Bytes that are counted at once.
CHUNK = 1 << 22


def byte_classes():
    """64 classes: 0 for ASCII other than letters, 1 to 26 for letters in either case, the others by their low five bits."""
    import numpy as np

    out = np.zeros(256, np.int32)
    for i in range(26):
        out[65 + i] = out[97 + i] = 1 + i
    out[128:] = 27 + np.arange(128) % 32
    return out


def _codes(text: str | None, classes):
    """Class of each byte, and the code of each trigram, the text padded by a blank at both ends."""
    import numpy as np

    c = classes[np.frombuffer(b" " + (text or "").encode("utf-8", "surrogatepass") + b" ", np.uint8)]
    return c, (c[:-2] << 12) | (c[1:-1] << 6) | c[2:]


def inventory(rows: DataFrame) -> tuple[str, ...]:
    """The languages to tell apart, in order: those that enough of the rows (declared) name by a code of two or three letters."""
    counts = rows.where(F.col("declared").rlike("^[a-z]{2,3}$")).groupBy("declared").agg(F.count("*").alias("n"))
    named = [(r["declared"], r["n"]) for r in counts.orderBy(F.desc("n"), "declared").limit(MOST_LANGUAGES).collect()]
    total = rows.count()
    return tuple(sorted(lang for lang, n in named if n * LEAST_SHARE >= total)) or LANGUAGES


def trigram_counts(rows: DataFrame, languages: tuple[str, ...]) -> DataFrame:
    """language, code, n over all rows (declared, text) whose declared language is in the inventory."""

    def count(frames: Iterator) -> Iterator:
        import numpy as np
        import pandas as pd

        classes, sums = byte_classes(), {}
        for frame in frames:
            for lang, texts in frame.groupby("declared")["text"]:
                held = sums.setdefault(lang, np.zeros(CLASSES**3, np.int64))
                codes, size = [], 0
                for text in texts:
                    codes.append(_codes(text, classes)[1])
                    size += len(codes[-1])
                    if size >= CHUNK:
                        held += np.bincount(np.concatenate(codes), minlength=len(held))
                        codes, size = [], 0
                if codes:
                    held += np.bincount(np.concatenate(codes), minlength=len(held))
        for lang, held in sums.items():
            at = np.flatnonzero(held)
            yield pd.DataFrame({"language": lang, "code": at.astype("int32"), "n": held[at]})

    known = rows.where(F.col("declared").isin(*languages)).select("declared", "text")
    return known.mapInPandas(count, "language string, code int, n long").groupBy("language", "code").agg(F.sum("n").alias("n"))


def models(counts: DataFrame, languages: tuple[str, ...]):
    """Log probabilities of a class after two others, as an array (codes, languages + 1); the last is the background."""
    import numpy as np

    raw = np.zeros((len(languages), CLASSES**3))
    got = counts.toPandas()  # at most CLASSES ** 3 rows for each language of the inventory
    for i, lang in enumerate(languages):
        own = got[got["language"] == lang]
        raw[i, own["code"]] = own["n"]
    each = raw.reshape(len(languages), CLASSES, CLASSES, CLASSES)
    pooled = each.sum((0, 1, 2)) + SMOOTH
    plain = pooled / pooled.sum()
    pairs = each.sum(1)
    second = (pairs + CLASSES * SMOOTH * plain) / (pairs.sum(-1, keepdims=True) + CLASSES * SMOOTH)
    third = (each + CLASSES * SMOOTH * second[:, None]) / (each.sum(-1, keepdims=True) + CLASSES * SMOOTH)
    background = np.broadcast_to(plain, each.shape[1:]).reshape(1, -1)
    return np.log(np.concatenate([third.reshape(len(languages), -1), background])).T.astype("f4")


def likelihoods(rows: DataFrame, model, languages: tuple[str, ...]) -> DataFrame:
    """doc_id, declared, address, host, letters, n, text (array of log likelihoods, the background last) of every row."""
    shared = rows.sparkSession.sparkContext.broadcast(model)
    schema = "doc_id long, mark long, declared string, address string, host string, letters long, n long, likely array<double>"

    def score(frames: Iterator) -> Iterator:
        import numpy as np
        import pandas as pd

        classes, logs = byte_classes(), shared.value
        for frame in frames:
            letters, n, likely = [], [], []
            for text in frame["text"]:
                c, codes = _codes(text, classes)
                total = np.zeros(logs.shape[1])
                for at in range(0, len(codes), CHUNK):
                    total += logs[codes[at : at + CHUNK]].sum(0, dtype=float)
                letters.append(int(np.count_nonzero(c)))
                n.append(len(codes))
                likely.append(total)
            out = frame[["doc_id", "mark", "declared", "address", "host"]].copy()
            yield out.assign(letters=letters, n=n, likely=likely, doc_id=pd.array(out["doc_id"].to_numpy(object), dtype=object))

    return rows.select(F.col("doc_id").cast("string").alias("doc_id"), F.xxhash64("text").alias("mark"), "declared", "address", "host", "text").mapInPandas(score, schema.replace("doc_id long", "doc_id string")).withColumn("doc_id", F.col("doc_id").cast("long"))


def family(host: Column) -> Column:
    """What a host has in common with its siblings: the name after its first dot, else the name without trailing digits."""
    after = F.regexp_extract(host, r"^[^.]+\.(.+\..+)$", 1)
    return F.when(after != "", after).otherwise(F.regexp_replace(host, r"[0-9]+$", ""))


def with_priors(ws: Workspace, scored: DataFrame, priors: DataFrame) -> DataFrame:
    """``scored`` with the prior of each row's host, null if it has none."""
    many = scored.where("host IS NOT NULL").groupBy("host").agg(F.count("*").alias("n"))
    hot = many.crossJoin(F.broadcast(scored.agg(F.count("*").alias("total")))).where(F.col("n") * HOT_SHARE > F.col("total")).select("host")  # one row
    priors = ws.keep(priors.join(F.broadcast(hot.withColumn("hot", F.lit(True))), "host", "left"), "priors", merge=True)
    known = F.broadcast(priors.where("hot").select("host", "prior"))
    first = scored.join(known, "host").select(*scored.columns, "prior")
    rest = scored.join(F.broadcast(priors.where("hot").select("host")), "host", "left_anti")
    others = rest.where("host IS NOT NULL").join(priors.where("hot IS NULL").select("host", "prior"), "host", "left").select(*scored.columns, "prior")
    none = rest.where("host IS NULL").withColumn("prior", F.lit(None).cast("array<double>"))
    return first.unionByName(others).unionByName(none)


def host_priors(scored: DataFrame, languages: tuple[str, ...]) -> DataFrame:
    """host and prior (array by language): counts of text-only decisions, each level leaning on the one above."""
    voted = scored.where("letters > 0 AND host IS NOT NULL").groupBy("host").agg(*[F.count_if(F.col("best") == i).cast("double").alias(f"n{i}") for i in range(len(languages))])
    counts = voted.select("host", family(F.col("host")).alias("family"), F.array(*[f"n{i}" for i in range(len(languages))]).alias("own"))
    add = lambda name: F.array(*[F.sum(F.get("own", F.lit(i))) for i in range(len(languages))]).alias(name)
    families = counts.groupBy("family").agg(add("kin"))
    world = counts.agg(add("all"))
    lean = lambda n, up: F.zip_with(n, up, lambda a, b: (a + LEAN * b) / (F.aggregate(n, F.lit(0.0), lambda x, y: x + y) + LEAN))
    even = F.array(*[F.lit(1.0 / len(languages))] * len(languages))
    # One row, so a broadcast of it is bounded.
    joined = counts.join(families, "family").join(F.broadcast(world))
    return joined.select("host", lean(F.col("own"), lean(F.col("kin"), lean(F.col("all"), even))).alias("prior"))


def identify(rows: DataFrame, languages: tuple[str, ...] | None = None) -> DataFrame:
    """Decisions for rows of doc_id, text, declared, address, host. ``languages``: the inventory, if not to be taken from the rows.

    Returns doc_id, mark (hash of the text), declared, text_lang, lang, posterior, letters and kept.
    """
    ws = Workspace(rows.sparkSession, "language")
    rows = rows.withColumn("declared", F.lower(F.substring_index("declared", "-", 1)))
    languages = languages or inventory(rows)
    counts = ws.keep(trigram_counts(rows, languages), "counts")
    scored = likelihoods(rows, models(counts, languages), languages)
    only = F.slice("likely", 1, len(languages))
    scored = ws.keep(scored.withColumn("best", F.array_position(only, F.array_max(only)).cast("int") - 1).withColumn("fits", F.array_max(only) >= F.element_at("likely", -1)), "scored")
    fused = with_priors(ws, scored, host_priors(scored, languages))

    def vote(name: str, reliable: float) -> Column:
        other = (1 - reliable) / max(1, len(languages) - 1)
        said = F.col(name).isin(*languages)
        return F.array(*[F.when(~said | F.col(name).isNull(), 0.0).when(F.col(name) == lang, F.log(F.lit(reliable))).otherwise(F.log(F.lit(other))) for lang in languages])

    even = F.array(*[F.lit(1.0 / len(languages))] * len(languages))
    parts = F.arrays_zip(only.alias("t"), vote("declared", RELIABLE_DECLARED).alias("d"), vote("address", RELIABLE_ADDRESS).alias("a"), F.transform(F.coalesce("prior", even), lambda p: F.log(p)).alias("h"))
    logs = F.transform(parts, lambda p: TEMPER * p["t"] + p["d"] + p["a"] + p["h"])
    fused = fused.withColumn("logs", logs).withColumn("top", F.array_max("logs"))
    total = F.aggregate("logs", F.lit(0.0), lambda s, x: s + F.exp(x - F.col("top")))
    fused = fused.withColumn("posterior", 1 / total).withColumn("lang", F.get(F.array(*map(F.lit, languages)), F.array_position("logs", F.col("top")).cast("int") - 1))
    kept = (F.col("letters") > 0) & F.col("fits") & (F.col("posterior") >= LEAST_POSTERIOR)
    return fused.select("doc_id", "mark", "declared", F.get(F.array(*map(F.lit, languages)), F.col("best")).alias("text_lang"), "lang", "posterior", "letters", kept.alias("kept"))


def from_documents(docs: DataFrame) -> DataFrame:
    """A document's source stands for its host; it has no address."""
    return docs.select("doc_id", "text", F.col("lang").alias("declared"), F.lit(None).cast("string").alias("address"), F.col("source").alias("host"))


def from_pages(pages: DataFrame) -> DataFrame:
    """Evidence of web pages: markup attribute, language in the address (first path part or country suffix) and host."""
    host = F.lower(F.regexp_extract("url", r"^[a-zA-Z]+://([^/:?#]+)", 1))
    path = F.lower(F.regexp_extract("url", r"^[a-zA-Z]+://[^/]+/([a-zA-Z]{2})(?:[/?#]|$)", 1))
    suffix = F.regexp_extract(host, r"\.([a-z]{2})$", 1)
    text = F.regexp_replace(F.regexp_replace(F.coalesce("html", F.lit("")), r"(?is)<(script|style)\b.*?</\1>", " "), r"<[^>]*>", " ")
    return pages.select(F.col("page_id").alias("doc_id"), text.alias("text"), F.lower(F.regexp_extract("html", r"(?i)<html[^>]*\blang=[\"']?([a-zA-Z-]+)", 1)).alias("declared"), F.when(path != "", path).otherwise(suffix).alias("address"), F.when(host != "", host).alias("host"))


def op7_evidence_fusion(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document, and every page with all its evidence: markup, address and host. A row has a doc_id or a page_id.

    Each table is a collection of its own: its inventory, models and priors are counted over its rows.
    """
    docs = identify(from_documents(table(spark, sf_dir, "documents"))).drop("mark").withColumn("page_id", F.lit(None).cast("long"))
    pages = page_languages(spark, sf_dir).withColumn("doc_id", F.lit(None).cast("long"))
    return docs.unionByName(pages)


def page_languages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The operator on every page alone."""
    return identify(from_pages(table(spark, sf_dir, "pages"))).drop("mark").withColumnRenamed("doc_id", "page_id")
