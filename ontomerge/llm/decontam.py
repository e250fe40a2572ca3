"""Benchmark decontamination with one Aho-Corasick automaton.

Items are normalised to words and cut into windows of consecutive words; all windows of all items form one automaton.
It reads words, each written as a few symbols, so that it has a few nodes for a word whatever the word's length.
A document is normalised to the same form once and scanned once; a match's offsets are mapped back to the original
text. Documents are never shuffled: the automaton goes to them. It is broadcast only while the items hold at most
ITEM_BYTES; beyond that the items are dealt into as many parts as needed, each its own automaton and pass, and the hits
of the parts are merged by document. The result doesn't depend on the number of passes.

Defined cases: null or wordless text has no words, no hits, and is not contaminated; a null item has no window; rows with
one item_id are one item, whose windows are those of all its rows; rows without an item_id are one item without a name,
which counts and is listed as null; equal rows get equal results; an empty table on either side gives no hits, a row for
every document; columns beyond doc_id and text are kept by `drop_contaminated`, whatever their names, and not read by the rest.
"""

from __future__ import annotations

import math
import re

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ontomerge.llm.common import by_text, holding, quoted, text_key, unused

#: Items of more bytes than this are scanned for in several passes. An automaton takes about 0.18 GB for a MB of items made of
#: random words (a test holds it to 0.25), in every Python worker.
ITEM_BYTES = 2 << 20
WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
#: Byte for byte: capitals to small letters; what is not a digit, a letter or beyond ASCII to a blank.
FOLD = bytes(b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256))
LOWER = {b: b + 32 for b in range(65, 91)}


def normal_words(text: str | None) -> list[str]:
    """The words as Latin-1 strings of their UTF-8 bytes: what the automaton reads."""
    return [w for w in text.encode("utf-8").translate(FOLD).decode("latin-1").split(" ") if w] if text else []


class Automaton:
    """All windows of `width` words of all items (item_id, text); an item of fewer words is one window.

    A word is `digits` symbols, each from an alphabet of its own, so that no match begins or ends within a word; words
    that no item holds are a symbol that no window holds. No node has more than `base` nodes below it.
    """

    def __init__(self, items: list[tuple[object, str | None]], width: int) -> None:
        import ahocorasick

        self.names: list[str | None] = []
        place: dict[str | None, int] = {}
        cut: list[tuple[int, list[str]]] = []
        for item, text in items:
            if words := normal_words(text):
                name = None if item is None else str(item)
                cut.append((place.setdefault(name, len(place)), words))
        self.names = list(place)
        vocabulary = list(dict.fromkeys(w for _, words in cut for w in words))
        self.digits = 2 if len(vocabulary) <= 1 << 16 else 3
        base = max(2, math.ceil(len(vocabulary) ** (1 / self.digits)) + 1)
        self.codes = {w: "".join(chr(1 + d * base + k // base**d % base) for d in range(self.digits)) for k, w in enumerate(vocabulary)}
        self.unknown = "\0" * self.digits
        owners: dict[str, tuple[int, ...]] = {}
        for k, words in cut:
            coded = self.coded(words)
            for at in range(max(1, len(words) - width + 1)):
                window = coded[at * self.digits : (at + width) * self.digits]
                if k not in owners.setdefault(window, ()):
                    owners[window] += (k,)
        self.machine = ahocorasick.Automaton() if owners else None
        if self.machine is not None:
            for window, ks in owners.items():
                self.machine.add_word(window, (len(window) // self.digits, ks))
            self.machine.make_automaton()

    def coded(self, words: list[str]) -> str:
        get, unknown = self.codes.get, self.unknown
        return "".join([get(w, unknown) for w in words])

    def scan(self, text: str | None) -> tuple[int, np.ndarray, set[int]]:
        """Number of words, the hit words' indices, the places in `names` of the items found."""
        words = normal_words(text)
        none = np.zeros(0, dtype=np.int64)
        found = list(self.machine.iter(self.coded(words))) if words and self.machine is not None else []
        if not found:
            return len(words), none, set()
        edge, items = np.zeros(len(words) + 1, dtype=np.int64), set()
        for end, (n, ks) in found:
            after = end // self.digits + 1
            edge[after - n] += 1
            edge[after] -= 1
            items.update(ks)
        return len(words), np.flatnonzero(np.cumsum(edge[:-1]) > 0), items


def original_spans(text: str, hit: np.ndarray) -> list[tuple[int, int]]:
    """Code point ranges of the original that runs of hit words cover."""
    places = [m.span() for m in WORD.finditer(text.translate(LOWER))]
    spans: list[tuple[int, int]] = []
    for k in hit:
        if spans and k and places[k - 1][1] == spans[-1][1]:
            spans[-1] = (spans[-1][0], places[k][1])
        else:
            spans.append(places[k])
    return spans


_built: list = [None, None]


def _machine(held, width: int) -> Automaton:
    """A worker builds the automaton once for all its tasks."""
    holding("automaton", lambda: _built.__setitem__(slice(None), [None, None]))
    if _built[0] is None or _built[0][0] is not held.value or _built[0][1] != width:
        _built[:] = [(held.value, width), Automaton(held.value, width)]
    return _built[1]


SCANNED = "n_words bigint, hit_words array<bigint>, item_ids array<string>, spans array<struct<start: bigint, end: bigint>>"


def _scanner(held, width: int):
    def make():
        machine = _machine(held, width)

        def scanned(texts: list[str | None]) -> list[tuple]:
            out = []
            for text in texts:
                n, hit, items = machine.scan(text)
                spans = original_spans(text, hit) if len(hit) else []
                names = sorted((machine.names[k] for k in items), key=lambda name: (name is None, name))
                out.append((n, hit.tolist(), names, [{"start": a, "end": b} for a, b in spans]))
            return out

        return scanned

    return make


def _parts(benchmark: DataFrame, item_bytes: int) -> tuple[DataFrame, int]:
    items = benchmark.select("item_id", "text").where("text is not null")
    total = items.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    return items, max(1, -(-int(total) // item_bytes))


def _part(items: DataFrame, part: int, parts: int) -> DataFrame:
    return items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(parts)) == part) if parts > 1 else items


def _held(items: DataFrame):
    """Items of one pass, at most about ITEM_BYTES."""
    return items.sparkSession.sparkContext.broadcast([tuple(r) for r in items.collect()])


def matches(docs: DataFrame, benchmark: DataFrame, width: int = 13, item_bytes: int = ITEM_BYTES) -> DataFrame:
    """doc_id and, for its whole text, the word count, indices of hit words, items with occurring windows, and spans."""
    items, parts = _parts(benchmark, item_bytes)
    if parts == 1:
        held = _held(items)
        return by_text(docs, ["doc_id"], SCANNED, _scanner(held, width))
    keyed = docs.select("doc_id", "text", text_key().alias("row_key"))
    merged = None
    for part in range(parts):
        held = _held(_part(items, part, parts))
        one = by_text(keyed, ["doc_id", "row_key"], SCANNED, _scanner(held, width)).withColumn("part", F.lit(part))
        merged = one if merged is None else merged.unionByName(one)
    merged = merged.groupBy("doc_id", "row_key").agg(
        F.count_if(F.col("part") == 0).cast("int").alias("copies"), F.max("n_words").alias("n_words"),
        F.array_sort(F.array_distinct(F.flatten(F.collect_set("hit_words")))).alias("hit_words"),
        F.array_sort(F.array_distinct(F.flatten(F.collect_set("item_ids")))).alias("item_ids"),
        F.array_sort(F.array_distinct(F.flatten(F.collect_set("spans")))).alias("spans"),
    )
    return merged.select("doc_id", "n_words", "hit_words", "item_ids", "spans", F.explode(F.sequence(F.lit(1), "copies")).alias("copy")).drop("copy")


def verdicts(found: DataFrame, share: int = 20) -> DataFrame:
    """One row per document. Contaminated: at least one hit word, and hit words are 1/`share` of all or more."""
    hits = F.size("hit_words").cast("bigint")
    return found.select(
        "doc_id", "n_words", hits.alias("n_hit"), F.size("item_ids").cast("bigint").alias("n_items"),
        F.sha2(F.array_join("item_ids", ","), 256).alias("items_sha256"), ((hits > 0) & (hits * share >= F.col("n_words"))).alias("contaminated"),
    )


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, width: int = 13, share: int = 20, item_bytes: int = ITEM_BYTES) -> DataFrame:
    """`docs` without the contaminated ones, all columns kept, without a shuffle: a task decides on the rows it reads."""
    items, parts = _parts(benchmark, item_bytes)
    hits, words, seen = (unused(n, docs.columns) for n in ("hit_words", "n_words", "seen_words"))
    scanned, kept = docs, list(docs.columns)
    for part in range(parts):
        counted = by_text(scanned, kept, f"`{hits}` array<bigint>, `{words}` bigint", _counter(_held(_part(items, part, parts)), width))
        total = F.array_distinct(F.concat(quoted(seen), quoted(hits))) if part else quoted(hits)
        scanned, kept = counted.withColumn(seen, total).drop(hits), [*docs.columns, seen]
        if part < parts - 1:
            scanned = scanned.drop(words)
    n = F.size(quoted(seen))
    return scanned.where(~((n > 0) & (n * share >= quoted(words)))).select(*[quoted(c) for c in docs.columns])


def _counter(held, width: int):
    def make():
        machine = _machine(held, width)
        return lambda texts: [(hit.tolist(), n) for n, hit, _ in map(machine.scan, texts)]

    return make
