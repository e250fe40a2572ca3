"""Learning candidate axioms with confidences from documents and pages.

Repeated sentences count once. For term statistics a first pass keeps distinct sentences per document; patterns count the
documents that say so, so they are searched where the texts are read, all in one pass, and only what is found is shuffled.
Statistics are sums that Spark combines before it shuffles. Patterns are those that occur in running text: "X is a Y", "X of Y",
"X by Y", "X with Y" and the like in four languages, and head nouns of compounds. Documents of all languages are read.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ontomerge.model import INSTANCE, SUB_CLASS

#: Terms: words of five letters and more, in any alphabet.
TERM = r"\p{L}{5,}"
#: The words of the patterns, in English, German, French and Spanish.
VERBS = ("is", "are", "ist", "sind", "est", "sont", "es", "son")
IS = f"(?:{'|'.join(VERBS)})(?: an?| eine?| une?| una)?"
IS_THE = "(?:is the|ist (?:der|die|das)|est (?:le|la)|es (?:el|la))"
LINKS = ("of", "by", "with", "von", "durch", "mit", "par", "avec", "por", "con", "de")
_IS, _IS_THE = (SUB_CLASS, IS, VERBS), (INSTANCE, IS_THE, ("is", "ist", "est", "es"))


@dataclass(frozen=True)
class LearnConfig:
    """What a batch runs and with which settings. `links`: words that join two terms into a property."""

    measure: str = "tfidf"
    min_docs: int = 3
    links: tuple[str, ...] = LINKS
    instances: bool = True
    min_conf: float = 0.0
    language: str | None = None


def sentences(docs: DataFrame, language: str | None = None) -> DataFrame:
    """(doc_id, sentence): distinct non-empty sentences of each document, cut at full stops and line ends."""
    return _said(docs, language).distinct()


def _said(docs: DataFrame, language: str | None = None) -> DataFrame:
    """`sentences` with repetitions, which needs no shuffle."""
    rows = docs if language is None else docs.where(F.col("lang") == language)
    cut = rows.where("text is not null").select("doc_id", F.explode(F.split("text", r"[.\n]")).alias("sentence"))
    return cut.select("doc_id", F.trim("sentence").alias("sentence")).where("sentence <> ''")


def term_counts(said: DataFrame) -> DataFrame:
    """(doc_id, term, tf) over distinct sentences."""
    terms = said.select("doc_id", F.explode(F.regexp_extract_all("sentence", F.lit(TERM), F.lit(0))).alias("term"))
    return terms.select("doc_id", F.lower("term").alias("term")).groupBy("doc_id", "term").agg(F.count("*").alias("tf"))


def concepts(docs: DataFrame, measure: str = "tfidf", min_docs: int = 3, language: str | None = None) -> DataFrame:
    """(term, df, tf, value, confidence): terms of at least `min_docs` documents.

    rtf: share of all tokens; tfidf: tf times ln(N/df), summed; entropy: of a term's spread over documents. The
    confidence is the value over the largest one. Sums per term suffice for all three, so documents are grouped once.
    """
    counts = term_counts(sentences(docs, language))
    n = (docs if language is None else docs.where(F.col("lang") == language)).count()
    tf = F.sum("tf").cast("double")
    per = counts.groupBy("term").agg(F.count("*").alias("df"), F.sum("tf").alias("tf"), F.sum(F.col("tf") * F.log(F.col("tf").cast("double"))).alias("tlogt"))
    if measure == "rtf":
        total = counts.agg(tf).first()[0] or 1.0
        value = F.col("tf") / F.lit(total)
    elif measure == "tfidf":
        value = F.col("tf") * F.log(F.lit(float(n)) / F.col("df"))
    elif measure == "entropy":
        value = F.log(F.col("tf").cast("double")) - F.col("tlogt") / F.col("tf")
    else:
        raise ValueError(measure)
    kept = per.where(F.col("df") >= min_docs).select("term", "df", "tf", value.alias("value"))
    top = kept.agg(F.max("value").alias("top"))
    return kept.crossJoin(F.broadcast(top)).select("term", "df", "tf", F.round("value", 6).alias("value"), F.round(F.when(F.col("top") > 0, F.col("value") / F.col("top")).otherwise(0.0), 6).alias("confidence"))


def _pairs(said: DataFrame, patterns: Sequence[tuple[str, str, Sequence[str]]]) -> DataFrame:
    """(doc_id, p, x, y) for "x link y", for each pattern (p, link, words): one of the words stands in whatever `link` matches,
    so that sentences without any aren't searched for it."""
    named, found = lambda p: lambda m: F.struct(F.lit(p).alias("p"), m.alias("m")), []
    for p, link, words in patterns:
        held = reduce(Column.__or__, [F.contains("sentence", F.lit(f" {w} ")) for w in words])
        matches = F.regexp_extract_all("sentence", F.lit(rf"(?:^|[^\p{{L}}]){TERM} {link} {TERM}"), F.lit(0))
        found.append(F.when(held, F.transform(matches, named(p))).otherwise(F.array()))
    each = said.select("doc_id", F.explode(F.flatten(F.array(*found))).alias("f"))
    ends = each.select("doc_id", "f.p", F.lower(F.regexp_extract("f.m", TERM, 0)).alias("x"), F.lower(F.substring_index("f.m", " ", -1)).alias("y"))
    return ends.where("x <> y")


def support(pairs: DataFrame, *by: str) -> DataFrame:
    """Distinct documents that say so, and a confidence that grows with them: support / (support + 2)."""
    n = pairs.select(*by, "doc_id").distinct().groupBy(*by).agg(F.count("*").alias("support"))
    return n.withColumn("confidence", F.round(F.col("support") / (F.col("support") + 2), 6))


def subclass_patterns(docs: DataFrame, language: str | None = None) -> DataFrame:
    """(x, y, support, confidence): "x is y", "x is a y", "x are y", and so in the other languages."""
    return support(_pairs(_said(docs, language), [_IS]), "x", "y")


def instance_patterns(docs: DataFrame, language: str | None = None) -> DataFrame:
    """(x, y, support, confidence): "x is the y", which names one thing of a class."""
    return support(_pairs(_said(docs, language), [_IS_THE]), "x", "y")


def relations(docs: DataFrame, links: Sequence[str] = LINKS, language: str | None = None) -> DataFrame:
    """(x, link, y, support, confidence)."""
    return support(_pairs(_said(docs, language), [(x, x, (x,)) for x in links]).withColumnRenamed("p", "link"), "x", "link", "y")


def head_rule(entities: DataFrame, label: str = "label") -> DataFrame:
    """(x, y): a label of several words is below the label that is its last word, where that is a label too."""
    words = entities.select(F.col(label).alias("x")).distinct()
    head = words.where(F.instr("x", " ") > 0).withColumn("y", F.substring_index("x", " ", -1))
    return head.join(words.select(F.col("x").alias("y")), "y", "left_semi").select("x", "y")


def _axioms(rows: DataFrame, predicate: Column, prefix_o: str = "term:") -> DataFrame:
    return rows.select(F.concat(F.lit("term:"), "x").alias("s"), predicate.alias("p"), F.concat(F.lit(prefix_o), "y").alias("o"), F.lit("learned").alias("origin"), "confidence")


def supports(docs: DataFrame, config: LearnConfig = LearnConfig()) -> DataFrame:
    """(p, x, y, support): in how many documents each pattern says so. Sums over batches of different documents are those
    of all documents, so arriving text adds up."""
    patterns = [(f"link:{x}", x, (x,)) for x in config.links] + [_IS] + [_IS_THE] * config.instances
    return support(_pairs(_said(docs, config.language), patterns), "p", "x", "y").drop("confidence")


def from_supports(sums: DataFrame, config: LearnConfig = LearnConfig()):
    """The learned ontology of summed supports, over all terms that they name; its axioms are stored, since every step of an
    integration reads them and would else read the texts again."""
    from ontomerge.model import Ontology
    from ontomerge.store import stored

    n = sums.groupBy("p", "x", "y").agg(F.sum("support").alias("support")).withColumn("confidence", F.round(F.col("support") / (F.col("support") + 2), 6))
    axioms = stored(keep_confident(_axioms(n, F.col("p")), config.min_conf), "learned")
    ends = axioms.select(F.explode(F.array("s", "o")).alias("id")).distinct().select("id", F.lit("class").alias("kind"), F.expr("substr(id, 6)").alias("label"))
    links = axioms.where(F.startswith("p", F.lit("link:"))).select("p").distinct().select(F.col("p").alias("id"), F.lit("property").alias("kind"), F.expr("substr(p, 6)").alias("label"))
    return Ontology(axioms, ends.unionByName(links))


def learn(docs: DataFrame, config: LearnConfig = LearnConfig()):
    """One batch: the learned ontology, over the terms that count as concepts."""
    from ontomerge.model import Ontology
    from ontomerge.store import stored

    terms = stored(concepts(docs, config.measure, config.min_docs, config.language).select("term", "confidence"), "concepts")
    known = lambda rows: rows.join(terms.select(F.col("term").alias("x")), "x", "left_semi").join(terms.select(F.col("term").alias("y")), "y", "left_semi")
    axioms = from_supports(known(supports(docs, config)), config).axioms
    classes = terms.select(F.concat(F.lit("term:"), "term").alias("id"), F.lit("class").alias("kind"), F.col("term").alias("label"))
    links = docs.sparkSession.createDataFrame([(f"link:{x}", "property", x) for x in config.links], "id string, kind string, label string")
    return Ontology(axioms, classes.unionByName(links))


def keep_confident(axioms: DataFrame, min_conf: float = 0.0) -> DataFrame:
    """Axioms of known confidence below the threshold go. A plain filter, so that a Parquet scan can skip row groups."""
    return axioms if min_conf <= 0 else axioms.where(F.col("confidence").isNull() | (F.col("confidence") >= min_conf))


def page_parts(pages: DataFrame) -> DataFrame:
    """(page_id, host, section, title, links): what a page's markup says, scripts and styles taken out first."""
    clean = F.regexp_replace("html", "(?s)<(script|style)[^>]*>.*?</(script|style)>", "")
    return pages.select("page_id", F.regexp_extract("url", "://([^/]+)/", 1).alias("host"), F.regexp_extract("url", "://[^/]+/([^/?#]+)", 1).alias("section"), clean.alias("h")).select(
        "page_id", "host", "section", F.regexp_extract("h", "<title>([^<]*)</title>", 1).alias("title"), F.regexp_extract_all("h", F.lit('<a href="/[^"]*">([^<]*)</a>'), F.lit(1)).alias("links")
    )


def from_pages(pages: DataFrame) -> DataFrame:
    """Axioms from loosely structured pages: a page belongs to its site's section, sections lie below the site, and a
    page mentions what its navigation links to. Confidence from support, as for texts."""
    parts = page_parts(pages)
    section = F.concat(F.lit("section:"), "host", F.lit("/"), "section")
    named = parts.where("section <> ''")
    typed = named.select(F.concat(F.lit("page:"), F.col("page_id").cast("string")).alias("s"), F.lit(INSTANCE).alias("p"), section.alias("o"), F.lit(1).alias("n"))
    below = named.groupBy("host", "section").agg(F.count("*").alias("n")).select(section.alias("s"), F.lit(SUB_CLASS).alias("p"), F.concat(F.lit("site:"), "host").alias("o"), "n")
    links = parts.select("page_id", F.explode("links").alias("link")).where("link <> ''").groupBy("page_id", "link").agg(F.count("*").alias("n"))
    mention = links.select(F.concat(F.lit("page:"), F.col("page_id").cast("string")).alias("s"), F.lit("prop:mentions").alias("p"), F.concat(F.lit("term:"), F.lower("link")).alias("o"), "n")
    every = typed.unionByName(below).unionByName(mention).groupBy("s", "p", "o").agg(F.sum("n").alias("n"))
    return every.select("s", "p", "o", F.lit("learned").alias("origin"), F.round(F.col("n") / (F.col("n") + 2), 6).alias("confidence"))
