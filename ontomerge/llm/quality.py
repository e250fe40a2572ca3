"""Quality rules under weak supervision.

Each rule looks at a document and votes good, bad, strongly bad, or abstains. No rule decides alone: expectation-maximisation
over the counts of all vote patterns estimates, without labels, the share of good documents and for every rule how often it
casts each vote in either class, and a document is kept by its posterior probability. So a vote weighs what it tells:
where good documents have a symptom too, it takes several. Toxicity is a second question with rules of its own and a second
fit, since a toxic text is otherwise well written: words by which toxic documents differ are learnt from a bounded number of
labelled documents and dealt to views by their hash; each view is a rule that sees its own words only, so that rules
share no evidence.

The documents are read once for statistics, which are stored (a few numbers each); the votes are a function of them.
What reaches the driver is the histogram of vote patterns: at most 4^rules rows, whatever the number of documents.

Defined cases: null or wordless text has zero in every statistic and fails the base test; with no documents the fit
keeps its start values; without labels of a language the rules on toxicity abstain for it; equal rows get equal verdicts;
extra columns of any name are kept by `filtered` and ignored by `assessed` (but `lang`, where the table has it).
"""

from __future__ import annotations

import math
import re
import zlib
from collections.abc import Mapping, Sequence
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ontomerge.llm.common import by_text, holding, quoted, stored, unused

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SYMBOL = re.compile(r"[#*$%&|<>]")
LETTERS = re.compile(r"[^\W\d_]+")
WINDOW = 5
#: Parts into which the words of toxic documents are dealt, each a rule of its own.
VIEWS = 2

STATS = (
    "n_words bigint, word_chars bigint, n_symbols bigint, n_dup_lines bigint, n_repeat_words bigint, n_lines bigint, n_capital_words bigint, "
    "n_marks bigint, n_distinct_words bigint, n_marked_words bigint, n_letters bigint, n_ends bigint, "
) + ", ".join(f"view_{v} bigint" for v in range(VIEWS))


def repeat_words(words: list[str]) -> int:
    """Words inside five-word windows that the text holds at least twice."""
    if len(words) < WINDOW + 1:
        return 0
    number: dict[str, int] = {}
    ids = np.fromiter((number.setdefault(w, len(number)) for w in words), dtype=np.int64, count=len(words))
    k = len(number)
    key = ids[: len(ids) - WINDOW + 1].copy()
    for j in range(1, WINDOW):  # renumber after each word, so that a key never overflows
        key = key * k + ids[j : len(ids) - WINDOW + 1 + j]
        if j < WINDOW - 1:
            key = np.unique(key, return_inverse=True)[1].reshape(-1).astype(np.int64)
    _, back, counts = np.unique(key, return_inverse=True, return_counts=True)
    repeated = counts[back.reshape(-1)] > 1
    edge = np.zeros(len(ids) + 1, dtype=np.int64)
    at = np.flatnonzero(repeated)
    np.add.at(edge, at, 1)
    np.add.at(edge, at + WINDOW, -1)
    return int((np.cumsum(edge[:-1]) > 0).sum())


#: How much more than chance explains: `surprise` from which a stem's words count, and from which a view votes at all.
SURPRISE, HINT = 3.5, 1.0


def surprise(k: int, expected: float) -> float:
    """Half the deviance of k events where `expected` come by chance (Poisson): chance gives so many with a probability of
    at most exp(-surprise)."""
    return k * math.log(k / expected) - k + expected if k > expected else 0.0


class Insults:
    """Words of toxic documents, by learnt stems of four or five letters: language -> stem -> share of the different words
    that begin so in documents that aren't toxic."""

    def __init__(self, stems: Mapping[str, Mapping[str, float]] | None = None) -> None:
        self.stems = stems or {}
        self.starts = {lang: frozenset(s[:4] for s in of) for lang, of in self.stems.items()}
        #: A word's longest learnt stem names it, so the shorter one's share is only counted for what is left to it.
        self.chance = {lang: sum(r for s, r in of.items() if s[:4] not in of or len(s) == 4) for lang, of in self.stems.items()}

    def views(self, parts: set[str], lang: str | None = None) -> tuple[int, ...]:
        """For the different runs of letters of a text, each view's 0, 1 or 2: no, weak or strong surprise at the number of different words that begin as learnt and
        fall to it; -1 where nothing is learnt for the language."""
        rates = self.stems.get(lang or "")
        if not rates:
            return (-1,) * VIEWS
        starts, different = self.starts[lang or ""], [w for w in parts if len(w) >= 4]
        counts = [0] * VIEWS
        for w in different:
            if w[:4] in starts and (w[:4] in rates or w[:5] in rates):
                counts[zlib.crc32(w.encode()) % VIEWS] += 1
        expected = max(self.chance[lang or ""] * len(different) / VIEWS, 1e-9)
        levels = (surprise(k, expected) if k else 0.0 for k in counts)
        return tuple((x >= HINT) + (x >= SURPRISE) for x in levels)


def statistics(text: str | None, insults: Insults = Insults(), lang: str | None = None) -> tuple[int, ...]:
    words = WORD.findall(text) if text else []
    if not words:
        return (0,) * (12 + VIEWS)
    seen: set[str] = set()
    dup = lines = 0
    for line in text.split("\n"):
        if WORD.search(line):
            lines += 1
            dup += line in seen
            seen.add(line)
    symbols, parts = len(SYMBOL.findall(text)), LETTERS.findall(text.lower())
    return (
        len(words), sum(map(len, words)), symbols, dup, repeat_words(words), lines,
        sum(w.isupper() and len(w) > 1 for w in words), text.count("!") + text.count("?"), len(set(words)),
        sum(SYMBOL.search(w) is not None for w in words) if symbols else 0, sum(map(len, parts)), sum(w[-1] in ".!?:" for w in words),
        *insults.views(set(parts), lang),
    )


#: Labelled documents from which insults are learnt, at most; stems learnt, at most.
LABELLED, STEMS = 10_000, 500


def language(docs: DataFrame) -> Column:
    """The language of a document; all are one language where the table has no column for it."""
    return F.coalesce(F.col("lang").cast("string"), F.lit("")) if "lang" in docs.columns else F.lit("")


def stem_rates(docs: DataFrame, labels: DataFrame, labelled: int = LABELLED, share: float = 0.05, lift: float = 20.0, risk: float = 0.05) -> dict[str, dict[str, float]]:
    """Word beginnings of four or five letters by which toxic documents of a language differ, from at most `labelled`
    labelled documents, with their share among the words of the others: language -> stem -> share.

    A stem counts in a document that has more different words of it than its share explains, so chance words in clean
    text discard no stem. It is learnt if it counts in `share` of the language's toxic documents, in these `lift` times
    as often as in others, beyond what chance gives among all stems tried (`risk`), and either with three different words
    (a word that only copies of one text share doesn't count) or in a fifth of the toxic documents."""
    picked = labels.where("doc_id is not null and toxic is not null").select("doc_id", "toxic").orderBy(F.xxhash64("doc_id"), "doc_id", "toxic").limit(labelled)
    texts = docs.select("doc_id", "text", language(docs).alias("lang")).join(F.broadcast(picked), "doc_id").where("text is not null")
    texts = texts.groupBy("text").agg(F.max((F.col("toxic") == 1).cast("int")).alias("toxic"), F.min("lang").alias("lang"))
    words = F.filter(F.array_distinct(F.regexp_extract_all(F.lower("text"), F.lit(r"\p{L}+"), F.lit(0))), lambda w: F.length(w) >= 4)
    texts = stored(texts.select(F.monotonically_increasing_id().alias("row"), "lang", "toxic", words.alias("words")), "labelled")
    sizes = texts.groupBy("lang").agg(F.sum("toxic").alias("n_toxic"), F.count_if(F.col("toxic") == 0).alias("n_clean"), F.sum(F.when(F.col("toxic") == 0, F.size("words")).otherwise(0)).alias("n_words"))
    word = texts.select("row", "lang", "toxic", F.size("words").alias("n"), F.explode("words").alias("word"))
    stem = word.select("*", F.explode(F.array_distinct(F.array(F.substring("word", 1, 4), F.substring("word", 1, 5)))).alias("stem"))
    kinds = stored(stem.groupBy("row", "lang", "toxic", "n", "stem").agg(F.count(F.lit(1)).alias("k")), "stems")
    rates = kinds.groupBy("lang", "stem").agg(F.sum(F.when(F.col("toxic") == 0, F.col("k")).otherwise(0)).alias("by_chance"))
    rates = rates.join(F.broadcast(sizes), "lang").select("lang", "stem", "n_toxic", "n_clean", F.expr("(by_chance + 0.5D) / greatest(n_words, 1)").alias("rate"))
    more = "{0} > {1} and {0} * ln({0} / {1}) - {0} + {1} >= {2}".format
    counts = kinds.join(rates, ["lang", "stem"]).where(more("k", "(rate * n)", f"{SURPRISE}D"))
    counts = counts.groupBy("lang", "stem", "rate", "n_toxic", "n_clean").agg(F.sum("toxic").alias("yes"), F.count_if(F.col("toxic") == 0).alias("no"))
    counts = stored(counts.where("yes + no >= 3").withColumn("odd", F.expr("n_toxic * (no + 0.5D) / greatest(n_clean, 1)")), "counting")
    tried = counts.groupBy("lang").agg(F.count(F.lit(1)).alias("tried"))
    said = stem.where("toxic = 1").groupBy("lang", "stem").agg(F.countDistinct("word").alias("n_kinds"))
    often = counts.join(F.broadcast(tried), "lang").where((F.col("yes") >= F.greatest(F.lit(3.0), share * F.col("n_toxic"))) & (F.col("yes") >= lift * F.col("odd")) & F.expr(more("yes", "odd", f"ln(tried / {risk}D)")))
    found = often.join(said, ["lang", "stem"]).where("n_kinds >= 3 or yes >= 0.2 * n_toxic").orderBy(F.desc("yes"), "lang", "stem").limit(STEMS)
    out: dict[str, dict[str, float]] = {}
    for r in found.collect():
        out.setdefault(r["lang"], {})[r["stem"]] = r["rate"]
    return out


def insult_stems(docs: DataFrame, labels: DataFrame, labelled: int = LABELLED, share: float = 0.05) -> list[str]:
    """The stems of `stem_rates`, of all languages."""
    return sorted({s for of in stem_rates(docs, labels, labelled, share).values() for s in of})


def measured(docs: DataFrame, keep: Sequence[str] = ("doc_id",), stems: Mapping[str, Mapping[str, float]] | None = None) -> DataFrame:
    def make():
        holding("statistics")
        insults = Insults(stems)
        return lambda texts, langs: [statistics(t, insults, lang) for t, lang in zip(texts, langs, strict=True)]

    return by_text(docs, list(keep), STATS, make, beside=language(docs))


@dataclass(frozen=True)
class Rule:
    """Votes strongly bad where `strong` holds, else bad where `bad` does, else good where `good` does, else abstains.
    What a vote weighs is learnt, so a good vote that most bad documents get as well says little."""

    name: str
    bad: str
    good: str
    strong: str = "false"


#: Thresholds are parameters; the weight of a vote is learnt.
QUALITY_RULES = (
    Rule("symbols", "n_symbols > 0.2 * n_words", "n_symbols <= 0.05 * n_words"),
    Rule("marked_words", "n_marked_words > 0.2 * n_words", "n_marked_words <= 0.05 * n_words"),
    Rule("letters", "n_letters < 0.8 * word_chars", "n_letters >= 0.9 * word_chars"),
    Rule("word_length", "word_chars > 10 * n_words or word_chars < 3 * n_words", "word_chars between 3.5 * n_words and 8 * n_words"),
    Rule("sentences", "n_words >= 40 and n_ends < 0.01 * n_words or n_ends > 0.5 * n_words", "n_ends between 0.02 * n_words and 0.3 * n_words"),
    Rule("repeated_words", "n_repeat_words > 0.2 * n_words", "n_repeat_words <= 0.05 * n_words"),
    Rule("repeated_lines", "n_dup_lines > 0.3 * n_lines and n_dup_lines >= 5", "n_dup_lines <= 0.1 * n_lines"),
    Rule("capitals", "n_capital_words > 0.4 * n_words", "n_capital_words <= 0.1 * n_words"),
    Rule("marks", "n_marks > 0.5 * n_words", "n_marks <= 0.1 * n_words"),
    Rule("variety", "n_words >= 16 and n_distinct_words < 0.55 * least(n_words, 50)", "n_distinct_words >= 0.7 * least(n_words, 50)"),
)
TOXIC_RULES = tuple(Rule(f"insults_{v}", f"view_{v} = 1", f"view_{v} = 0", f"view_{v} = 2") for v in range(VIEWS))
#: Votes by the letter that stands for them.
LETTERS_OF_VOTES = "gbs"


def votes(rules: Sequence[Rule]) -> Column:
    """One letter a rule: g, b, s or a."""
    return F.concat(*[F.when(F.expr(r.strong), "s").when(F.expr(r.bad), "b").when(F.expr(r.good), "g").otherwise("a") for r in rules])


@dataclass(frozen=True)
class Fit:
    """`balance`: the share of good documents. `rates`: for each rule, and for good and bad documents, how the votes that it
    casts divide into good, bad and strongly bad ones."""

    balance: float
    rates: np.ndarray

    def posterior(self, pattern: str) -> float:
        """Probability that a document with these votes is good. An abstention says nothing."""
        odds = math.log(self.balance / (1 - self.balance))
        for letter, rate in zip(pattern, self.rates, strict=True):
            if letter != "a":
                k = LETTERS_OF_VOTES.index(letter)
                odds += math.log(rate[0, k] / rate[1, k])
        return 1 / (1 + math.exp(-max(-700.0, min(700.0, odds))))

    def accuracies(self) -> list[tuple[float, float]]:
        """For each rule: the share of right votes among those on good documents, and among those on bad ones."""
        return [(float(r[0, 0]), float(1 - r[1, 0])) for r in self.rates]


#: What is assumed before any document is seen, as counts: of good and bad documents; of good, bad and strongly bad votes on either.
PRIOR_SHARE = (16.0, 4.0)
PRIOR_VOTES = np.array([[18.0, 1.5, 0.5], [10.0, 5.0, 5.0]])


def fitted(counts: Mapping[str, int], n_rules: int, rounds: int = 1000) -> Fit:
    """EM from the counts of vote patterns, votes independent given a document's class, abstentions without meaning.

    Maximum a posteriori under the prior counts, which are also the start: they say which class is the good one, that rules
    are mostly right on good documents, and that a bad document shows only some of the symptoms.
    """
    names = sorted(counts)
    n = np.array([counts[p] for p in names], dtype=float)
    cast = np.array([[[c == v for v in LETTERS_OF_VOTES] for c in p] for p in names], dtype=float).reshape(len(names), n_rules, 3)
    start = PRIOR_VOTES / PRIOR_VOTES.sum(axis=1, keepdims=True)
    share, rates = PRIOR_SHARE[0] / sum(PRIOR_SHARE), np.repeat(start[None], n_rules, axis=0)
    for _ in range(rounds):
        odds = math.log(share / (1 - share)) + np.einsum("prv,rv->p", cast, np.log(rates[:, 0] / rates[:, 1]))
        q = 1 / (1 + np.exp(-np.clip(odds, -700, 700)))
        old, weight = (share, rates), np.stack([n * q, n * (1 - q)])
        sums = np.einsum("cp,prv->rcv", weight, cast) + PRIOR_VOTES
        rates = sums / sums.sum(axis=2, keepdims=True)
        share = (weight[0].sum() + PRIOR_SHARE[0]) / (n.sum() + sum(PRIOR_SHARE))
        if max(abs(share - old[0]), np.abs(rates - old[1]).max()) < 1e-9:
            break
    return Fit(float(share), rates)


def base_failed() -> Column:
    return F.expr("n_words < 10 or 100 * n_repeat_words > 20 * n_words")


def learnt(measures: DataFrame, rules: Sequence[Rule], of: Column | None = None) -> tuple[Fit, dict[str, float]]:
    """The fit over all documents with words (and with `of`), and the posterior of every pattern that occurs in them."""
    rows = measures.where("n_words > 0") if of is None else measures.where("n_words > 0").where(of)
    counts = {r["v"]: r["count"] for r in rows.groupBy(votes(rules).alias("v")).count().collect()}
    fit = fitted(counts, len(rules))
    return fit, {p: fit.posterior(p) for p in counts}


def fits(measures: DataFrame) -> tuple[dict[str, float], dict[str, float]]:
    """Probabilities of good quality and of not being toxic, by vote pattern. The base test has decided on what fails it, so
    quality is learnt from the rest; else the many that fail would be all that the second class stands for."""
    return learnt(measures, QUALITY_RULES, ~base_failed())[1], learnt(measures, TOXIC_RULES)[1]


def _lookup(pattern: Column, of: dict[str, float]) -> Column:
    """Patterns are at most 3^rules, so the map stays small."""
    if not of:
        return F.lit(0.0)
    return F.coalesce(F.element_at(F.create_map(*[F.lit(x) for kv in sorted(of.items()) for x in kv]), pattern), F.lit(0.0))


def judged(measures: DataFrame, threshold: float = 0.5) -> DataFrame:
    """`measures` with quality, clean (probability of not being toxic), base_failed and kept."""
    good, clean = fits(measures)
    out = measures.withColumn("quality", _lookup(votes(QUALITY_RULES), good)).withColumn("clean", _lookup(votes(TOXIC_RULES), clean)).withColumn("base_failed", base_failed())
    return out.withColumn("kept", ~F.col("base_failed") & (F.col("quality") >= threshold) & (F.col("clean") >= threshold))


def assessed(docs: DataFrame, threshold: float = 0.5, labels: DataFrame | None = None) -> DataFrame:
    """One row per document: doc_id, statistics, quality, clean, base_failed, kept. With `labels` (doc_id, toxic), words of
    toxic documents are learnt from a bounded number of labelled documents."""
    stems = stem_rates(docs, labels) if labels is not None else {}
    return judged(stored(measured(docs, stems=stems), "quality"), threshold)


def filtered(docs: DataFrame, threshold: float = 0.5, labels: DataFrame | None = None) -> DataFrame:
    """The documents kept, with all their columns. They are stored once with their statistics beside them, so that neither
    the texts are shuffled nor the statistics worked out again after the fit."""
    stems = stem_rates(docs, labels) if labels is not None else {}
    inner = [f.split()[0] for f in STATS.split(", ")]
    safe: list[str] = []
    for c in docs.columns:
        safe.append(c if c in ("doc_id", "text", "lang") else unused(f"of_{c}", [*inner, *safe, *docs.columns]))
    measures = stored(measured(docs.toDF(*safe), safe, stems), "quality")
    good, clean = fits(measures)
    kept = measures.where(~base_failed() & (_lookup(votes(QUALITY_RULES), good) >= threshold) & (_lookup(votes(TOXIC_RULES), clean) >= threshold))
    return kept.select(*[quoted(s) for s in safe]).toDF(*docs.columns)
