"""Secret scans with a battery of randomness tests.

Fixed patterns find secrets that announce themselves. Beyond them, every long run of token characters is given an
encoding (hexadecimal, base 32, base 36 or base 64) from the characters it uses, separators and words between them
left out in a token of one case, and is tested for randomness in that encoding: chi-squared uniformity over the alphabet, runs above and below its middle, and serial correlation of
neighbours. The three p-values combine by Bonferroni. Ordinary words go through the same tests for each encoding and show
how random ordinary text of that length looks: common words joined to every length, so that each class of lengths has its null
whatever the corpus holds, and the letter-only runs of the corpus. In every class of lengths and encoding a threshold is set so
that the expected share of ordinary tokens among those reported stays below `fdr`.

DataFrame functions only. Texts are read once; what is found is stored, a few numbers per document. Only histograms of
test results, a bounded number of rows, are gathered to set thresholds.

Defined cases: null text counts as empty; offsets are code points, the end not included; equal rows get equal results;
empty tables give no rows; lengths from 512 on are one class.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ontomerge.llm.common import stored

#: Kinds in their order, and what a match must be.
ASSIGN = r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = "AKIA[A-Z0-9]{14,}"
HEX = "[0-9a-f]{16,}"
KINDS = ("assign", "access", "hex", "random")
TOKEN = "[A-Za-z0-9+/_-]{20,}"
#: One cheap test for anything at all, before offsets are worked out.
ANY = r"(?i:passw|secret|token|api_?key)|AKIA[A-Z0-9]{14}|[A-Za-z0-9+/_-]{16}"
BINS = 64
#: Words that ordinary strings are joined from, classes of lengths (powers of two), strings in a class.
COMMON = (
    "the of and to in is you that it he was for on are as with his they at be this have from or one had by word but not what all were we when your can said "
    "there use an each which she do how their if will up other about out many then them these so some her would make like him into time has look two more write "
    "go see number no way could people my than first water been call who oil its now find long down day did get come made may part over new sound take only little work know place year"
).split()
CLASSES, CONTROLS = range(4, 10), 1000
SPAN = "struct<start:int,end:int,value:string>"


def spans(text: str, pattern: str, group: int = 0) -> Column:
    """Leftmost matches that don't overlap, as structs (start, end, value of `group`); the pieces between give offsets."""
    wholes, values, between = F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), F.regexp_extract_all(text, F.lit(pattern), F.lit(group)), F.split(text, pattern, -1)
    steps = F.zip_with(F.zip_with(between, wholes, lambda p, m: F.struct(F.length(p).alias("gap"), F.length(m).alias("len"))), values, lambda s, v: F.struct(s["gap"].alias("gap"), s["len"].alias("len"), v.alias("value")))
    empty = F.struct(F.lit(0).alias("at"), F.array().cast(f"array<{SPAN}>").alias("out"))

    def step(acc: Column, x: Column) -> Column:
        start = acc["at"] + x["gap"]
        return F.struct((start + x["len"]).alias("at"), F.concat(acc["out"], F.array(F.struct(start.alias("start"), (start + x["len"]).alias("end"), x["value"].alias("value")))).alias("out"))

    found = F.aggregate(F.filter(steps, lambda x: x["len"].isNotNull()), empty, step, lambda acc: acc["out"])
    return F.when(F.regexp_like(text, F.lit(pattern)), found).otherwise(F.array().cast(f"array<{SPAN}>"))


#: Characters that join the parts of a token (as in a UUID); only base 64 reads them.
SEPARATORS = "+/_-"


def encoding(token: Column) -> Column:
    """Name of the narrowest encoding that the token fits; null for digits alone and for words joined by separators.

    Letters of one case, or with a capital first, are a word. Letters of both cases in another order may be a word too, or
    joined ones, but a key as well; the ordinary strings they are compared with are such words.
    """
    bare = F.translate(token, SEPARATORS, "")
    digit, letter, both = bare.rlike("[0-9]"), bare.rlike("[A-Za-z]"), bare.rlike("[a-z]") & bare.rlike("[A-Z]")
    return (
        F.when(token.rlike("^([A-Z]?[a-z]+|[A-Z]+)$"), "word").when(token.rlike("^[A-Za-z]+$"), "base64").when(~(digit & letter), None)
        .when(both, "base64").when(bare.rlike("^([0-9a-f]+|[0-9A-F]+)$"), "hex").when(bare.rlike("^[A-Z2-7]+$"), "base32").otherwise("base36")
    )


def coded_part(token: Column, code: Column) -> Column:
    """What is tested of a token: of one in one case, the parts that aren't letters alone. What is left under 16 characters
    belongs to no class of lengths and is never reported."""
    part = F.translate(F.regexp_replace(token, "(?<![^+/_-])[A-Za-z]+(?![^+/_-])", ""), SEPARATORS, "")
    return F.when(code.isin("base64", "word"), token).otherwise(part)


#: Alphabets by encoding, as read after folding case where the encoding has one case.
ALPHABETS = {
    "word": "abcdefghijklmnopqrstuvwxyz",
    "hex": "0123456789abcdef",
    "base32": "abcdefghijklmnopqrstuvwxyz234567",
    "base36": "0123456789abcdefghijklmnopqrstuvwxyz",
    "base64": "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/",
}


def two_sided(z: Column) -> Column:
    """P(|normal| > |z|) by a logistic approximation, right to about 0.0003."""
    a = F.least(F.abs(z), F.lit(12.0))
    return F.lit(2.0) / (1 + F.exp(1.5976 * a + 0.07056 * a * a * a))


def tested(found: DataFrame, token: str, name: str) -> DataFrame:
    """`found` with `p`, the combined p-value under randomness, for a token column and its encoding."""
    folded = F.when(F.col(name) == "base64", F.translate(token, "-_", "+/")).otherwise(F.lower(token))
    alphabet = F.coalesce(*[F.when(F.col(name) == n, F.lit(a)) for n, a in ALPHABETS.items()])
    out = found.withColumn("t_", folded).withColumn("a_", alphabet).withColumn("n_", F.length("t_").cast("double")).withColumn("k_", F.length("a_").cast("double"))
    out = out.withColumn("v_", F.expr("transform(split(t_, ''), c -> cast(instr(a_, c) as double))"))
    squares = F.expr("aggregate(array_distinct(split(t_, '')), 0D, (s, c) -> s + power(length(t_) - length(replace(t_, c, '')), 2))")
    out = out.withColumn("chi_", F.col("k_") / F.col("n_") * squares - F.col("n_")).withColumn("bits_", F.expr("array_join(transform(v_, x -> if(x > k_ / 2, '1', '0')), '')"))
    out = out.withColumn("ones_", F.expr("n_ - length(replace(bits_, '1', ''))")).withColumn("pq_", F.expr("2 * ones_ * (n_ - ones_)"))
    out = out.withColumn("runs_", F.expr("1 + (length(bits_) - length(replace(bits_, '01', ''))) / 2 + (length(bits_) - length(replace(bits_, '10', ''))) / 2"))
    out = out.withColumn("mean_", F.expr("aggregate(v_, 0D, (s, x) -> s + x) / n_")).withColumn("var_", F.expr("aggregate(v_, 0D, (s, x) -> s + (x - mean_) * (x - mean_))"))
    out = out.withColumn("lag_", F.expr("aggregate(zip_with(slice(v_, 1, size(v_) - 1), slice(v_, 2, size(v_)), (x, y) -> (x - mean_) * (y - mean_)), 0D, (s, x) -> s + x)"))
    chi = F.expr("(chi_ - (k_ - 1)) / sqrt(2 * (k_ - 1) * (1 - 1 / n_))")
    runs = F.expr("if(pq_ <= n_, 12D, (runs_ - 1 - pq_ / n_) / sqrt(pq_ * (pq_ - n_) / (n_ * n_ * (n_ - 1))))")
    serial = F.expr("if(var_ = 0, 12D, lag_ / var_ * sqrt(n_) + 1 / sqrt(n_))")
    p = F.least(F.lit(1.0), 3 * F.least(two_sided(chi), two_sided(runs), two_sided(serial)))
    return out.withColumn("p", p).drop("t_", "a_", "n_", "k_", "v_", "chi_", "bits_", "ones_", "pq_", "runs_", "mean_", "var_", "lag_")


def length_class(value: str) -> Column:
    return F.least(F.floor(F.log2(F.length(value))), F.lit(CLASSES[-1])).cast("int")


def binned() -> Column:
    return F.least(F.floor(F.col("p") * BINS), F.lit(BINS - 1)).cast("int").alias("bin")


def in_all(plain: DataFrame) -> DataFrame:
    """Ordinary strings (value), once for each encoding whose tokens they are compared with: as they are, but in hexadecimal,
    which has too few letters for words, as the hexadecimal form of their characters."""
    each = plain.withColumn("code", F.explode(F.array(*[F.lit(n) for n in ALPHABETS if n != "word"])))
    form = F.substring(F.lower(F.hex("value")), F.lit(1), F.length("value"))
    return each.withColumn("value", F.when(F.col("code") == "hex", form).otherwise(F.col("value"))).withColumn("as_", F.col("code")).withColumn("coded", F.lit(False))


def controls(spark: SparkSession) -> DataFrame:
    """Ordinary strings (value): common words, a third of them with a capital, joined to lengths of every class, the same in every run."""
    words = F.array(*[F.lit(w.capitalize() if k % 3 == 0 else w) for k, w in enumerate(COMMON)])
    rows = spark.range(len(CLASSES) * CONTROLS).withColumn("low", F.expr(f"cast(power(2, {CLASSES[0]} + id % {len(CLASSES)}) as int)"))
    size = F.greatest(F.col("low") + F.pmod(F.xxhash64("id"), F.col("low")), F.lit(20))
    joined = F.array_join(F.transform(F.sequence(F.lit(1).cast("bigint"), size), lambda i: F.element_at(words, (F.pmod(F.xxhash64("id", i), F.lit(len(COMMON))) + 1).cast("int"))), "")
    return rows.select(F.substring(joined, F.lit(1), size.cast("int")).alias("value"))


def scanned(docs: DataFrame) -> DataFrame:
    """One row per document: doc_id, base spans (start, rank, end), and other tokens (start, end, value)."""
    none = F.array().cast(f"array<{SPAN}>")
    source = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).withColumn("any_", F.col("text").rlike(ANY))
    only = lambda c: F.when(F.col("any_"), c).otherwise(none)
    assign = only(F.filter(spans("text", ASSIGN, 1), lambda s: F.length(s["value"]) >= 12))
    return source.select("doc_id", assign.alias("assign"), only(spans("text", ACCESS)).alias("access"), only(spans("text", HEX)).alias("hex"), only(spans("text", TOKEN)).alias("tokens"))


def ranked(kind: str) -> Column:
    k = KINDS.index(kind)
    return F.transform(kind, lambda s: F.struct(s["start"].alias("start"), F.lit(k).alias("kind"), s["end"].alias("end")))


def written(spans_: Column) -> Column:
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(F.array_sort(spans_), lambda s: F.concat_ws(":", F.element_at(names, s["kind"] + 1), s["start"].cast("string"), s["end"].cast("string"))), ",")


def found(docs: DataFrame, fdr: float = 0.05) -> DataFrame:
    """One row per document: doc_id, the numbers of fixed matches, base (structs), random (structs), and `tokens` tested."""
    raw = scanned(docs).select(F.monotonically_increasing_id().alias("row"), "*")
    raw = raw.withColumn("base", F.concat(ranked("assign"), ranked("access"), ranked("hex")))
    outside = lambda t: ~F.exists("base", lambda b: (b["start"] < t["end"]) & (t["start"] < b["end"]))
    raw = stored(raw.select("row", "doc_id", *[F.size(k).cast("bigint").alias(f"n_{k}") for k in KINDS[:3]], "base", F.filter("tokens", outside).alias("tokens")), "scan")
    each = raw.select("row", F.explode("tokens").alias("t")).select("row", "t.start", "t.end", "t.value", encoding(F.col("t.value")).alias("code")).where("code is not null")
    each = each.withColumn("value", coded_part(F.col("value"), F.col("code"))).where(F.length("value") >= 1 << CLASSES[0])
    coded = each.where("code <> 'word'").withColumn("as_", F.col("code")).withColumn("coded", F.lit(True))
    plain = in_all(each.where("code = 'word'").drop("code")).unionByName(in_all(controls(docs.sparkSession)), allowMissingColumns=True)
    each = tested(coded.unionByName(plain), "value", "as_").select("row", "start", "end", "code", "coded", length_class("value").alias("lengths"), binned())
    each = stored(each, "tests")
    limits = thresholds(each, fdr)
    hits = each.where("coded").join(F.broadcast(limits), ["lengths", "code"]).where("bin >= least_bin")
    hits = hits.groupBy("row").agg(F.collect_list(F.struct("start", F.lit(3).alias("kind"), "end")).alias("random"))
    joined = raw.drop("tokens").join(hits, "row", "left")
    return joined.withColumn("random", F.coalesce("random", F.array().cast("array<struct<start:int,kind:int,end:int>>")))


def thresholds(each: DataFrame, fdr: float) -> DataFrame:
    """(lengths, code, least_bin): the lowest bin from which on ordinary tokens are expected to be at most `fdr` of the coded ones.

    Expected: the share of ordinary strings of that class of lengths, tested for that encoding, that look at least so random, times the number of
    coded tokens. The lowest bin of all, which rejects randomness, never counts. At most 6 classes times 4 encodings times BINS rows.
    """
    bins = each.groupBy("lengths", "code", "bin").agg(F.count_if(F.col("coded")).alias("c"), F.count_if(~F.col("coded")).alias("w"))
    up = Window.partitionBy("lengths", "code").orderBy(F.col("bin").desc())
    all_ = Window.partitionBy("lengths", "code")
    rate = bins.select("lengths", "code", "bin", F.sum("c").over(up).alias("c"), F.sum("w").over(up).alias("w"), F.sum("c").over(all_).alias("nc"), F.sum("w").over(all_).alias("nw"))
    good = rate.where((F.col("bin") > 0) & (F.col("c") > 0) & ((F.col("w") + 1) / (F.col("nw") + 1) * F.col("nc") / F.col("c") <= fdr))
    return good.groupBy("lengths", "code").agg(F.min("bin").alias("least_bin"))


def digested(docs: DataFrame, fdr: float = 0.05) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans."""
    out = found(docs, fdr)
    return out.select("doc_id", "n_assign", "n_access", "n_hex", F.sha2(written(F.col("base")), 256).alias("base_sha256"), written(F.concat("base", "random")).alias("spans"))
