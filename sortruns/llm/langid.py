"""Language identification by cross-parsing entropy over suffix automata.

For each language a suffix automaton accepts every substring of its labelled text. A document is
parsed greedily into longest matches against each automaton; the fewer phrases, weighted by the bits
that name a place in the reference, the closer the language.

Texts are parsed in blocks side by side, and each block anew from where the one before it ends until both parses
are in the same state, so phrases run on across blocks. Letters beyond the most frequent ones are spelt by the
bytes of their UTF-8 form, so no two letters count as one however many the languages have.

Defined results: null or letterless text is `und` with score 0; ties go to the first language name;
with no labelled row at all, every document is `und`. Repeated rows are judged alike, alone.
"""

from __future__ import annotations

import hashlib
from array import array
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import held, held_out, slices, tidy

#: Bounds of the fit: whole labelled texts of up to so many characters are taken, until they have as many together,
REFERENCE_CHARS = 40_000
#: and of so many labelled documents per language at most, by order of a hash of their id.
REFERENCE_DOCS = 64
#: Letters with a symbol of their own.
LETTERS = 128
#: Texts are parsed whole, in blocks of so many symbols that are parsed side by side.
BLOCK = 512
_FLAG = np.int32(1 << 30)
_UNKNOWN, _GAP = 0, 1
_letters: list[np.ndarray] = []


def letters() -> np.ndarray:
    if not _letters:
        _letters.append(np.array([chr(i).isalpha() for i in range(0x110000)]))
    return _letters[0]


def codes(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """Lower-case code points of all texts with runs of non-letters as one 0, and their offsets."""
    low = [(t or "").lower() for t in texts]
    at = np.cumsum([0, *map(len, low)])
    all_codes = np.frombuffer("".join(low).encode("utf-32-le", "surrogatepass"), np.uint32).copy()
    if not len(all_codes):
        return all_codes, at
    all_codes[~letters()[all_codes]] = 0
    keep = np.ones(len(all_codes), bool)
    keep[1:] = (all_codes[1:] != 0) | (all_codes[:-1] != 0)
    keep[at[:-1][at[:-1] < len(all_codes)]] = True
    kept = np.concatenate([[0], np.cumsum(keep)])
    return all_codes[keep], kept[at]


def automaton(symbols: list[int], width: int) -> np.ndarray:
    """Transitions of the suffix automaton as a flat table, state * width + symbol.

    An entry holds the next state times width. Where the current phrase ends, it holds the state that
    the next phrase is in after this symbol, plus a flag; state 1 stands for a symbol never seen.
    """
    blank = array("i", [-1]) * width
    step = blank * 2  # row by row, as states come to be; state 1 is free for unseen symbols
    link, length = [-1, -1], [0, 0]
    last = 0
    for c in symbols:
        new = len(link)
        step.extend(blank)
        link.append(0)
        length.append(length[last] + 1)
        p = last
        while p >= 0 and step[p * width + c] < 0:
            step[p * width + c] = new
            p = link[p]
        if p >= 0:
            q = step[p * width + c]
            if length[p] + 1 == length[q]:
                link[new] = q
            else:
                twin = len(link)
                link.append(link[q])
                length.append(length[p] + 1)
                step.extend(step[q * width : (q + 1) * width])
                while p >= 0 and step[p * width + c] == q:
                    step[p * width + c] = twin
                    p = link[p]
                link[q] = link[new] = twin
        last = new
    table = np.frombuffer(step, np.int32).reshape(-1, width)
    fresh = np.where(table[0] >= 0, table[0], 1) * width + _FLAG
    none = table[0] < 0
    for at in range(0, len(table), 4096):  # in place: a worker has no room for copies
        part = table[at : at + 4096]
        np.copyto(part, np.where(part < 0, fresh, part * width))
    table[0][none] = width  # a phrase of one unseen symbol starts here
    return table.ravel()


def _parse(table: np.ndarray, symbol: np.ndarray, start: np.ndarray, size: np.ndarray, continues: np.ndarray) -> np.ndarray:
    """Phrases that begin in each block; one that continues another block takes up its state."""
    order = np.argsort(-size, kind="stable")
    first, longest = start[order], int(size.max(initial=0))
    active = np.searchsorted(-size[order], -np.arange(longest), "left")
    states, breaks = np.zeros((longest + 1, len(size)), np.int32), np.zeros((longest + 1, len(size)), np.int32)
    for t in range(longest):
        m = active[t]
        to = table[states[t, :m] + symbol[first[:m] + t]]
        states[t + 1, :m] = to & (_FLAG - 1)
        breaks[t + 1, :m] = breaks[t, :m] + (to >> 30)
    lane = np.empty(len(size), np.int64)
    lane[order] = np.arange(len(size))  # column of each block
    fresh_end, total = states[size, lane], breaks[size, lane]
    end, count = fresh_end.copy(), np.where(continues, 0, total + 1)
    came = np.full(len(size), -1, np.int32)  # the state that a block was last parsed on from
    todo = np.flatnonzero(continues)
    while len(todo):
        came[todo] = end[todo - 1]
        b, state, found = todo, came[todo].copy(), np.zeros(len(todo), np.int32)
        t = 0
        while len(b):
            met = state == states[t, lane[b]]  # from here on as parsed before
            done = met | (size[b] == t)
            if done.any():
                end[b[done]] = np.where(met[done], fresh_end[b[done]], state[done])
                count[b[done]] = found[done] + np.where(met[done], total[b[done]] - breaks[t, lane[b[done]]], 0)
                b, state, found = b[~done], state[~done], found[~done]
            if len(b):
                to = table[state + symbol[start[b] + t]]
                found += to >> 30
                state = to & (_FLAG - 1)
            t += 1
        todo = np.flatnonzero(continues[1:] & (came[1:] != end[:-1])) + 1
    return count


class Models:
    """The languages' automata over one common alphabet."""

    def __init__(self, references: dict[str, str]):
        self.langs = sorted(references)
        parts = {k: codes([references[k]])[0] for k in self.langs}
        seen = Counter(c for p in parts.values() for c in p.tolist() if c)
        alphabet = [c for c, _ in sorted(seen.items(), key=lambda x: (x[0] >= 128, -x[1], x[0]))[:LETTERS]]
        self.symbol = np.zeros(0x110000, np.uint8)
        self.symbol[alphabet] = np.arange(2, 2 + len(alphabet))
        self.symbol[0] = _GAP
        spelt = sorted({x for c in set(seen) - set(alphabet) for x in chr(c).encode()})
        self.byte = np.zeros(256, np.uint8)
        self.byte[spelt] = np.arange(2 + len(alphabet), 2 + len(alphabet) + len(spelt))
        self.width = 2 + len(alphabet) + len(spelt)
        parts = [self.spelling(p, np.array([0, len(p)]))[0] for p in parts.values()]
        self.tables = [automaton(p.tolist(), self.width) for p in parts]
        self.bits = np.array([np.log2(max(2, len(p))) for p in parts])

    def spelling(self, points: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Symbols of code points, and the offsets of the texts in them."""
        symbol = self.symbol[points]
        rare = np.flatnonzero((symbol == _UNKNOWN) & (points >= 128))
        if not len(rare):
            return symbol, at
        c = points[rare].astype(np.int64)
        size = np.ones(len(points), np.int64)
        size[rare] = 2 + (c >= 0x800) + (c >= 0x10000)
        to = np.concatenate([[0], np.cumsum(size)])
        out = np.repeat(symbol, size)
        for k in range(4):  # the k-th byte from the end
            own = size[rare] > k
            last = size[rare][own] == k + 1
            head = np.array([0, 0, 0xC0, 0xE0, 0xF0])[size[rare][own]]
            byte = np.where(last, head | c[own] >> 6 * k, 0x80 | (c[own] >> 6 * k & 0x3F))
            out[to[rare][own] + size[rare][own] - 1 - k] = self.byte[byte]
        return out, to[at]

    def phrases(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """By text: phrases against each language, letters, symbols."""
        points, cut = codes(texts)
        symbol, at = self.spelling(points, cut)
        n = np.diff(at)
        blocks = -(-n // BLOCK)
        doc = np.repeat(np.arange(len(texts)), blocks)
        nth = np.arange(len(doc)) - np.repeat(np.cumsum(blocks) - blocks, blocks)
        start, size = at[doc] + nth * BLOCK, np.minimum(BLOCK, n[doc] - nth * BLOCK)
        out = np.zeros((len(texts), len(self.tables)), np.int64)
        for k, table in enumerate(self.tables):
            count = _parse(table, symbol, start, size, nth > 0)
            out[:, k] = np.bincount(doc, count, len(texts))
        has = np.concatenate([[0], np.cumsum(points != 0)])
        return out, has[cut[1:]] - has[cut[:-1]], n

    def classify(self, texts: list[str | None]) -> tuple[list[str], np.ndarray]:
        """Language and score by text. The score is the runner-up's share of the two least code lengths."""
        if not self.langs:
            return ["und"] * len(texts), np.zeros(len(texts))
        count, letter, n = self.phrases(texts)
        cost = count * self.bits / np.maximum(n, 1)[:, None]
        best = np.argmin(cost, 1)
        least = np.sort(cost, 1)
        score = least[:, 1] / np.maximum(least[:, 0] + least[:, 1], 1e-300) if len(self.langs) > 1 else np.ones(len(texts))
        return [self.langs[b] if x else "und" for b, x in zip(best.tolist(), letter.tolist(), strict=True)], np.where(letter > 0, score, 0.0)


def loaded(references: dict[str, str]) -> Models:
    """The models of these references."""
    key = hashlib.sha256(repr(sorted(references.items())).encode()).hexdigest()
    return held(("languages", key), lambda: Models(references))


def learn(docs: DataFrame, chars: int = REFERENCE_CHARS, most: int = REFERENCE_DOCS) -> dict[str, str]:
    """Reference text by language, from whole texts of labelled rows that aren't held out.

    Rows of at most `chars` characters come in the order of a hash of their id until they have that many together;
    a language with longer texts only is learnt from its shortest. Two scans: one for the hash threshold, one of the
    chosen rows.
    """
    rows = docs.select("doc_id", "text", "lang").where(F.col("lang").isNotNull() & F.col("text").isNotNull() & F.col("doc_id").isNotNull() & ~held_out("doc_id"))
    rows = rows.withColumn("h", F.pmod(F.xxhash64("doc_id"), F.lit(1 << 40))).withColumn("long", F.length("text") > chars)
    sizes = rows.groupBy("lang").agg(F.count_if(~F.col("long")).alias("short"), F.min(F.when(F.col("long"), F.length("text"))).alias("least")).collect()
    if not sizes:
        return {}
    chosen = F.lit(False)
    for r in sizes:
        some = ~F.col("long") & (F.col("h") < int(min(1.0, 2.0 * most / r["short"]) * (1 << 40))) if r["short"] else F.length("text") == r["least"]
        chosen |= (F.col("lang") == r["lang"]) & some
    found: dict[str, list] = {}
    for r in rows.where(chosen).select("lang", "h", "doc_id", F.col("text")).collect():
        found.setdefault(r["lang"], []).append((r["h"], r["doc_id"], r["text"]))
    out = {}
    for lang, rs in found.items():
        text = ""
        for _, _, t in sorted(rs)[:most]:
            text += t + "\n"
            if len(text) >= chars:
                break
        out[lang] = text
    return out


def language(text: Column | str, references: dict[str, str]) -> Column:
    """Struct (lang, score) of each text."""

    @F.arrow_udf("lang string, score double")
    def parse(text: pa.Array) -> pa.Array:
        model = loaded(references)
        lang, score = [], []
        for a, b in slices(text, 1 << 18):
            x, y = model.classify(text[a:b].to_pylist())
            lang += x
            score += y.tolist()
        tidy()
        return pa.StructArray.from_arrays([pa.array(lang, pa.string()), pa.array(score, pa.float64())], ["lang", "score"])

    return parse(text)


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    found = docs.select("doc_id", held_out("doc_id").alias("held_out"), language("text", learn(docs)).alias("found"))
    return found.select("doc_id", "held_out", F.col("found.lang").alias("lang_pred"), F.col("found.score").alias("score"))
