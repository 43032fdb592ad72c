"""Quality rules: divergence of a document's histograms from those of its language."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .shared import kept, words

#: Character classes as the inside of a character class of a regular expression; what none of them holds is `other` (letters).
CLASSES = {"upper": r"\p{Lu}", "digit": r"\p{Nd}", "symbol": r"#*$%&|<>", "punct": r".,;:!?'\"()\[\]{}/_@\-"}


def bind(value: Column, body: Callable[[Column], Column]) -> Column:
    """`body` of a value that is computed once for each row."""
    return F.element_at(F.transform(F.array(value), body), 1)


def repeated_words(w: Column, span: int = 5) -> Column:
    """Words of an array that lie in a window of `span` words found twice or more, each counted once.

    Hashes of the windows only sort out texts without a repeat; the others are decided on the windows themselves.
    """

    def exact(w: Column) -> Column:
        windows = F.transform(F.sequence(F.lit(1), F.size(w) - (span - 1)), lambda i: F.struct(F.array_join(F.slice(w, i, span), " ").alias("window"), i.alias("at")))

        def runs(s: Column) -> Column:
            at = lambda i: F.get(s, i)["window"]
            twice = F.transform(s, lambda x, i: F.when((x["window"] == F.coalesce(F.when(i > 0, at(i - 1)), F.lit(""))) | (x["window"] == F.coalesce(at(i + 1), F.lit(""))), x["at"]))
            zero = F.struct(F.lit(0).alias("upto"), F.lit(0).alias("n"))
            step = lambda a, i: F.struct((i + span - 1).alias("upto"), (a["n"] + i + span - 1 - F.greatest(a["upto"], i - 1)).alias("n"))
            return F.aggregate(F.array_sort(F.filter(twice, lambda i: i.isNotNull())), zero, step, lambda a: a["n"])

        return bind(F.array_sort(windows), runs)

    def screened(h: Column) -> Column:
        keys = F.slice(F.transform(h, lambda x, i: F.xxhash64(x, *[F.get(h, i + k) for k in range(1, span)])), 1, F.size(h) - (span - 1))
        return bind(keys, lambda k: F.size(F.array_distinct(k)) < F.size(k))

    n = F.size(w)
    doubtful = F.when(n > span, bind(F.transform(w, lambda x: F.xxhash64(x)), screened)).otherwise(F.lit(False))
    return F.when(doubtful, exact(w)).otherwise(F.lit(0)).cast("long")


def features(docs: DataFrame) -> DataFrame:
    """One pass over the texts: the base measures and class counts of each document, and the hash of its text."""
    text = F.coalesce(F.col("text"), F.lit(""))
    d = docs.select("doc_id", "lang", text.alias("text"), words(text).alias("w"))
    count = lambda inside: F.length(F.regexp_replace("text", f"[^{inside}]++", "")).cast("long")
    lines = F.filter(F.split("text", "\n"), lambda x: F.btrim(x, F.lit(" \t\n\x0b\x0c\r")) != "")
    out = {
        "th": F.xxhash64("text"),
        "n_words": F.size("w").cast("long"),
        "n_chars": F.length("text").cast("long"),
        "word_chars": F.length(F.array_join("w", "")).cast("long"),
        "n_dup_lines": bind(lines, lambda x: (F.size(x) - F.size(F.array_distinct(x))).cast("long")),
        "n_repeat_words": repeated_words(F.col("w")),
    }
    out |= {f"c_{k}": count(v) for k, v in CLASSES.items()}
    return d.select("doc_id", "lang", *[v.alias(k) for k, v in out.items()])


def _spoken(docs: DataFrame) -> DataFrame:
    """Each word of each document in lower case: doc_id, lang, th, place in the text, word."""
    text = F.coalesce(F.col("text"), F.lit(""))
    d = docs.select("doc_id", "lang", F.xxhash64(text).alias("th"), words(F.lower(text)).alias("w"))
    return d.select("doc_id", "lang", "th", F.posexplode("w").alias("at", "word"))


def _classes(total: bool = False) -> Column:
    s = F.sum if total else (lambda c: c)
    known = [F.col(f"c_{k}") for k in CLASSES]
    space = F.col("n_chars") - F.col("word_chars")
    rest = F.col("word_chars") - sum(known[1:], known[0])
    return F.array(*[s(c).cast("double") for c in [*known, space, rest]])


def references(feats: DataFrame, docs: DataFrame, common: int = 24, least_share: float = 0.001) -> DataFrame:
    """For each language with at least `least_share` of the labelled documents (so at most 1 / least_share of them),
    and pooled under a null language: class counts, the `common` most frequent words and their counts. All words of all
    documents are counted; each task sums its own before they are dealt."""
    langs = feats.where("lang is not null").groupBy("lang").agg(F.count(F.lit(1)).alias("n"))
    total = langs.agg(F.sum("n")).first()[0] or 0
    known = langs.where(F.col("n") >= least_share * total).select(F.col("lang").alias("_l"))
    both = F.explode(F.array_distinct(F.array(F.col("lang"), F.lit(None).cast("string"))))
    sums = feats.groupBy("lang").agg(_classes(total=True).alias("cls"), F.sum("n_words").alias("nw"))
    add = lambda k: F.sum(F.col("cls")[k])
    sums = sums.select(both.alias("ref"), "cls", "nw").groupBy("ref").agg(F.array(*[add(k) for k in range(len(CLASSES) + 2)]).alias("cls"), F.sum("nw").alias("nw"))
    text = F.coalesce(F.col("text"), F.lit(""))
    counts = docs.select("lang", F.explode(words(F.lower(text))).alias("word")).groupBy("lang", "word").agg(F.count(F.lit(1)).alias("n"))
    counts = counts.select(both.alias("ref"), "word", "n").groupBy("ref", "word").agg(F.sum("n").alias("n"))
    place = F.row_number().over(Window.partitionBy("ref").orderBy(F.desc("n"), "word"))
    top = counts.withColumn("place", place).where(F.col("place") <= common).groupBy("ref").agg(F.array_sort(F.collect_list(F.struct("place", "word", "n"))).alias("top"))
    t = top.withColumnRenamed("ref", "_r")
    ref = sums.join(t, F.col("ref").eqNullSafe(F.col("_r")), "left").join(known, F.col("ref") == F.col("_l"), "left").where("ref is null or _l is not null")
    words_ = F.transform("top", lambda x: x["word"])
    numbers = F.transform("top", lambda x: x["n"].cast("double"))
    return ref.select(F.col("ref"), F.col("cls").alias("ref_classes"), words_.alias("ref_words"), F.concat(numbers, F.array(F.col("nw") - F.aggregate(numbers, F.lit(0.0), lambda a, x: a + x))).alias("ref_counts"))


def common_counts(docs: DataFrame, refs: DataFrame, common: int) -> DataFrame:
    """How often each document has each of its reference's common words: doc_id, lang, th, `seen` (rows alike in these,
    whose words are counted together) and `hist`. Documents without a word are left out."""
    listed = refs.select(F.col("ref").alias("_r"), F.posexplode("ref_words").alias("place", "_w"))  # at most 1000 references
    known = refs.select(F.col("ref").alias("_k")).where("_k is not null")
    spoken = _spoken(docs).join(F.broadcast(known), F.col("lang") == F.col("_k"), "left")
    hits = spoken.join(F.broadcast(listed), (F.col("word") == F.col("_w")) & F.col("_k").eqNullSafe(F.col("_r")), "left").where("at = 0 or place is not null")
    each = [F.sum(F.when(F.col("place") == k, 1).otherwise(0)) for k in range(common)]
    return hits.groupBy("doc_id", "lang", "th").agg(F.sum(F.when(F.col("at") == 0, 1).otherwise(0)).alias("seen"), F.array(*each).alias("hist"))


def js_distance(p: Column, q: Column) -> Column:
    """Jensen-Shannon distance, base 2, of two histograms of counts; 0 where either is empty."""
    total = lambda a: F.aggregate(a, F.lit(0.0), lambda s, x: s + x)

    def part(x: Column, y: Column) -> Column:
        return F.when(x > 0, x * F.log2(2 * x / (x + y))).otherwise(0.0)

    def of(s: Column) -> Column:
        terms = F.zip_with(p, q, lambda a, b: part(a / s["p"], b / s["q"]) + part(b / s["q"], a / s["p"]))
        return F.when((s["p"] > 0) & (s["q"] > 0), F.sqrt(F.greatest(F.lit(0.0), F.aggregate(terms, F.lit(0.0), lambda a, x: a + x) / 2))).otherwise(0.0)

    return bind(F.struct(total(p).alias("p"), total(q).alias("q")), of)


def quality(docs: DataFrame, common: int = 24, class_limit: float = 0.22, word_limit: float = 0.4, least_chars: int = 100, least_words: int = 50) -> DataFrame:
    """Base rules and the divergence verdict for each document.

    A document is held against its language's reference, or against the pooled one where its language is null or rare.
    Texts under `least_chars` characters or `least_words` words are too short for the histogram in question, which then
    has no say. `kept` is false for base_failed (under 10 words, or over 20 % of them in repeated windows), for a
    distance above its limit, and for a text of `least_words` or more with none of the reference's common words, whose
    distance depends on the share of these words in the reference and can be under any fixed limit. A null or empty text has no words and fails; repeated rows are judged alike.
    """
    feats = kept(features(docs), "features")
    refs = kept(references(feats, docs, common), "references")
    known = refs.select(F.col("ref").alias("_k")).where("_k is not null")
    f = feats.join(F.broadcast(known), F.col("lang") == F.col("_k"), "left")  # at most 1000 languages
    joined = f.join(F.broadcast(refs), F.col("_k").eqNullSafe(F.col("ref")))
    counted = kept(common_counts(docs, refs, common).select(*[F.col(c).alias(f"_{c}") for c in ("doc_id", "lang", "th", "seen", "hist")]), "common")
    joined = joined.join(counted, F.col("doc_id").eqNullSafe(F.col("_doc_id")) & F.col("lang").eqNullSafe(F.col("_lang")) & (F.col("th") == F.col("_th")), "left")
    own = F.when(F.col("_hist").isNotNull(), F.transform("_hist", lambda x: (x / F.col("_seen")).cast("double"))).otherwise(F.array(*[F.lit(0.0)] * common))
    hist = F.slice(own, F.lit(1), F.greatest(F.coalesce(F.size("ref_words"), F.lit(0)), F.lit(1)))
    hist = bind(hist, lambda h: F.concat(h, F.array(F.col("n_words") - F.aggregate(h, F.lit(0.0), lambda a, x: a + x))))
    none = (F.col("n_words") >= least_words) & (F.size("ref_words") > 0) & (F.element_at("_bins", -1) == F.col("n_words"))
    failed = (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))
    out = joined.withColumn("_bins", hist).withColumns(
        {
            "base_failed": failed,
            "js_class": F.when(F.col("n_chars") >= least_chars, js_distance(_classes(), F.col("ref_classes"))).otherwise(0.0),
            "no_common": F.coalesce(none, F.lit(False)),
            "js_words": F.when((F.col("n_words") >= least_words) & F.col("ref_words").isNotNull(), js_distance(F.col("_bins"), F.col("ref_counts"))).otherwise(0.0),
        }
    )
    verdict = ~F.col("base_failed") & (F.col("js_class") <= class_limit) & (F.col("js_words") <= word_limit) & ~F.col("no_common")
    return out.select("doc_id", "n_words", "word_chars", F.col("c_symbol").alias("n_symbols"), "n_dup_lines", "n_repeat_words", "base_failed", verdict.alias("kept"), F.round("js_class", 9).alias("js_class"), F.round("js_words", 9).alias("js_words"))
