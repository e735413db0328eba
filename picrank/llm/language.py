"""Language identification by cross-parsing entropy.

A suffix automaton per language accepts every string of that language's sample text. A text is parsed against each:
a phrase is the longest string from its place on that the sample has, the next phrase starts after it. A language
whose sample shares long strings with the text needs few phrases; the one with the fewest per character wins.

The parse runs in lockstep over many stretches of text at once, a row of states per language. A longer text is several
stretches of `stretch` characters: all are first parsed from a phrase's start, then each again from the state in which
the one before it ended, until no end changes. Parses soon fall into step, so this takes a round or two, and the phrases
are those of the whole text.

Bounds of the fit, all parameters: at most `sample_rows` rows per language (those with the smallest hash of their id)
and `sample_rows * row_chars` characters of whole texts; texts of up to `row_chars` characters come first, longer ones
only where these do not fill the sample, shortest first. No text is cut. Every whole text is parsed. Every letter of
the samples has its own code: moves by the `dense_symbols` most frequent ones are a bit each, those by all others are
sorted keys. Every Python worker holds the model, which takes 25 bytes a
sampled character of the given texts.

Edge cases: null texts and texts without a letter (a character of a Unicode letter category) are `und` with score 0; with nothing learnt every text is `und`;
ties go to the alphabetically first language; repeated rows each get their result; an empty table gives an empty
one; extra columns are ignored; characters no sample has are phrases of their own.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import importable, text_batches
from .quality import held_out


class SuffixAutomaton:
    """Transitions of the automaton of all substrings, grown symbol by symbol."""

    def __init__(self):
        self.next: list[dict[int, int]] = [{}]
        self.link, self.length, self.last = [-1], [0], 0

    def add(self, symbol: int) -> None:
        nxt, link, length = self.next, self.link, self.length
        new = len(nxt)
        nxt.append({})
        link.append(0)
        length.append(length[self.last] + 1)
        p = self.last
        while p >= 0 and symbol not in nxt[p]:
            nxt[p][symbol] = new
            p = link[p]
        if p >= 0:
            q = nxt[p][symbol]
            if length[q] != length[p] + 1:
                copy = len(nxt)
                nxt.append(nxt[q].copy())
                link.append(link[q])
                length.append(length[p] + 1)
                while p >= 0 and nxt[p].get(symbol) == q:
                    nxt[p][symbol] = copy
                    p = link[p]
                link[q] = copy
                q = copy
            link[new] = q
        self.last = new

    def moves(self, symbols: int) -> np.ndarray:
        """Rows (state, symbol, next state) for symbols under `symbols`."""
        return np.fromiter((x for s, row in enumerate(self.next) for c, t in row.items() if c < symbols for x in (s, c, t)), np.int64).reshape(-1, 3)


class Languages:
    """The learnt languages: names, the code of every character, and the moves of all automata in a row. Most states
    have one move, so a state has a bit for each of the dense_symbols most frequent letters and the place of its first
    next state; the bits under a letter's count on to its own. Sorted keys (state, symbol) hold the other letters."""

    def __init__(self, samples: dict[str, list[str]], dense_symbols: int = 64):
        from collections import Counter

        self.names = sorted(samples)
        seen = Counter(c for texts in samples.values() for t in texts for c in t.lower() if c.isalpha())
        kept = [c for c, _ in sorted(seen.items(), key=lambda x: (-x[1], x[0]))]
        self.symbols = len(kept) + 2  # code 0: anything but a letter; the last: other letters, which no sample has
        self.width = min(len(kept), dense_symbols) + 1
        self.words = -(-self.width // 64)  # masks of a state
        self.of_char = np.zeros(0x110000, np.min_scalar_type(self.symbols))
        for i in range(0x110000):
            if chr(i).isalpha():
                self.of_char[i] = self.symbols - 1
        for k, c in enumerate(kept):
            self.of_char[ord(c)] = k + 1
        grown, sizes = [np.zeros((0, 3), np.int64)], [0]
        for name in self.names:
            automaton = SuffixAutomaton()
            for text in samples[name]:
                for c in self.codes(text).tolist():
                    if c != self.symbols - 1:
                        automaton.add(c)
                automaton.add(self.symbols)  # a border that no text has
            start = sum(sizes)  # states are numbered through, so a state alone names its language
            grown.append(automaton.moves(self.symbols) + [start, 0, start])
            sizes.append(len(automaton.next))
        self.roots = np.cumsum(sizes)[:-1]
        rows = np.concatenate(grown)
        rows = rows[np.lexsort((rows[:, 1], rows[:, 0]))]
        near, rest = rows[rows[:, 1] < self.width], rows[rows[:, 1] >= self.width]
        cells = near[:, 0] * self.words + near[:, 1] // 64
        self.masks = np.zeros(sum(sizes) * self.words, np.uint64)
        np.bitwise_or.at(self.masks, cells, np.uint64(1) << (near[:, 1] % 64).astype(np.uint64))
        self.before = (np.searchsorted(cells, np.arange(len(self.masks))) - 1).astype(np.int32)  # the place before a mask's first
        self.next = np.append(near[:, 2], -1).astype(np.int32)
        self.keys, self.targets = rest[:, 0] * self.symbols + rest[:, 1], rest[:, 2].astype(np.int32)
        of_all = np.arange(self.symbols, dtype=self.of_char.dtype)
        self.from_root = self.moves(np.tile(self.roots, (self.symbols, 1)), of_all)

    def moves(self, state: np.ndarray, symbol: np.ndarray) -> np.ndarray:
        """[lane, language]: the next state of each state by its lane's symbol, -1 where there is none."""
        if not len(self.masks):
            return np.full(state.shape, -1)
        low = np.minimum(symbol, self.width - 1)[:, None]
        cell = state if self.words == 1 else state * self.words + low // 64
        mask = self.masks.take(cell) << (63 - low % 64).astype(np.uint64)  # the lane's symbol is the highest bit
        out = self.next.take(self.before.take(cell) + np.bitwise_count(mask)).astype(np.int64)
        out[mask < 1 << 63] = -1
        beyond = np.flatnonzero(symbol >= self.width)
        if len(beyond):
            keys = state[beyond] * self.symbols + symbol[beyond, None]
            at = np.searchsorted(self.keys, keys)
            found = at < len(self.keys)
            found[found] = self.keys[at[found]] == keys[found]
            got = np.full(keys.shape, -1)
            got[found] = self.targets[at[found]]
            out[beyond] = got
        return out

    def codes(self, text: str) -> np.ndarray:
        """Codes of the lower-cased text, runs of other characters as one."""
        got = self.of_char[np.frombuffer(text.lower().encode("utf-32-le", "replace"), np.uint32)]
        if len(got) > 1:
            got = got[np.concatenate([[True], (got[1:] != 0) | (got[:-1] != 0)])]
        return got

    def parse(self, stretches: list[np.ndarray], start: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """[language, stretch]: phrases that end within each stretch, parsed from a state, and the states at its end."""
        sizes = np.fromiter(map(len, stretches), np.int64, len(stretches))
        order = np.argsort(-sizes, kind="stable")
        lanes = np.zeros((sizes.max(initial=0), len(stretches)), self.of_char.dtype)
        for lane, k in enumerate(order.tolist()):
            lanes[: sizes[k], lane] = stretches[k]
        active = np.searchsorted(-sizes[order], -np.arange(len(lanes)), side="left")  # lanes longer than the step
        state, names = np.ascontiguousarray(start.T[order]), len(self.names)  # [lane, language]: those at work come first, without gaps
        count = np.zeros(state.shape, np.int32)
        unknown = (self.from_root < 0).reshape(-1)
        from_root = np.where(self.from_root < 0, self.roots, self.from_root).reshape(-1)
        for step in range(len(lanes)):
            m = active[step]
            c = lanes[step, :m]
            moved = self.moves(state[:m], c)
            ended = np.flatnonzero(moved < 0)
            lane = ended // names
            row = ended - lane * names
            at = c.take(lane).astype(np.int64) * names + row
            inside = state[:m].reshape(-1).take(ended) != self.roots.take(row)
            # the phrase so far ends, and a symbol that the sample lacks is a phrase by itself
            count[:m].reshape(-1)[ended] += inside.astype(np.int32) + unknown.take(at)
            moved.reshape(-1)[ended] = from_root.take(at)
            state[:m] = moved
        counts, ends = np.empty_like(count.T), np.empty_like(state.T)
        counts[:, order], ends[:, order] = count.T, state.T
        return counts, ends

    def phrases(self, stretches: list[np.ndarray], after: list[int] | None = None) -> np.ndarray:
        """[language, stretch]: phrases that end in each stretch; a text's last stretch has its open one too. after[k]: the
        stretch that k goes on from, -1 if it begins a text."""
        after = np.full(len(stretches), -1) if after is None else np.array(after)
        root = np.repeat(self.roots[:, None], len(stretches), axis=1)
        start = root.copy()
        counts, ends = self.parse(stretches, start)
        later = np.flatnonzero(after >= 0)
        while len(wrong := later[(ends[:, after[later]] != start[:, later]).any(axis=0)]):
            start[:, wrong] = ends[:, after[wrong]]
            counts[:, wrong], ends[:, wrong] = self.parse([stretches[k] for k in wrong.tolist()], start[:, wrong])
        last = np.ones(len(stretches), bool)
        last[after[later]] = False
        return counts + ((ends != root) & last)


def learn(docs: DataFrame, sample_rows: int = 40, row_chars: int = 4000) -> Languages:
    """Samples of each non-null language outside the held-out fold."""
    n = F.length("text")
    rows = docs.where(F.col("lang").isNotNull() & ~held_out() & (F.length(F.trim("text")) > 0)).select("lang", "text", n.alias("n"), F.greatest(n, F.lit(row_chars)).alias("size"), F.xxhash64("doc_id").alias("h"))
    picked = rows.selectExpr("*", "row_number() over (partition by lang order by size, h, text) as k").where(F.col("k") <= sample_rows)
    fit = picked.selectExpr("*", "sum(n) over (partition by lang order by k) as total").where((F.col("k") == 1) | (F.col("total") <= sample_rows * row_chars))
    samples: dict[str, list[str]] = {}
    for r in fit.select("lang", "text", "k").orderBy("lang", "k").collect():
        samples.setdefault(r["lang"], []).append(r["text"])
    return Languages(samples)


def predict(docs: DataFrame, languages: Languages, stretch: int = 2048, sharpness: float = 30.0, extra: list[str] | None = None) -> DataFrame:
    """(doc_id, lang_pred, score[, extra columns]) of every whole text."""
    importable(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(languages)
    extra = extra or []
    others = [c for c in extra if c != "text"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = shared.value
        for batch in text_batches(batches, 4 << 20):
            stretches, owner, after, letters = [], [], [], []
            for i, x in enumerate(batch.column(1)):
                codes = known.codes(x.as_py() or "") if known.names else np.zeros(0, np.uint8)
                letters.append(bool(codes.any()))
                codes = codes if letters[-1] else codes[:0]
                for at in range(0, len(codes), stretch):
                    after.append(len(stretches) - 1 if at else -1)
                    stretches.append(codes[at : at + stretch])
                    owner.append(i)
            n = batch.num_rows
            names, scores = ["und"] * n, np.zeros(n)
            if stretches:
                sizes = np.bincount(owner, [len(s) for s in stretches], n)
                rate = np.stack([np.bincount(owner, p, n) for p in known.phrases(stretches, after)]) / np.maximum(sizes, 1)
                best = rate.argmin(axis=0)
                weight = np.exp(-sharpness * (rate - rate.min(axis=0)))
                share = 1 / weight.sum(axis=0)
                for i in np.flatnonzero(letters).tolist():
                    names[i], scores[i] = known.names[best[i]], share[i]
            kept = dict(zip(["doc_id", "text", *others], batch.columns, strict=True))
            yield pa.RecordBatch.from_arrays([*(kept[c] for c in ["doc_id", *extra]), pa.array(names), pa.array(scores)], names=["doc_id", *extra, "lang_pred", "score"])

    schema = "doc_id long" + "".join(f", `{c}` {docs.schema[c].dataType.simpleString()}" for c in extra) + ", lang_pred string, score double"
    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"), *others).mapInArrow(run, schema)


def identify(docs: DataFrame) -> DataFrame:
    """(doc_id, held_out, lang_pred, score)."""
    return predict(docs, learn(docs)).withColumn("held_out", F.coalesce(held_out(), F.lit(False)))
