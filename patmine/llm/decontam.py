"""Benchmark decontamination with a generalised suffix automaton of the test items' words.

The automaton holds every run of words of every item. A document's words are streamed through it; after each word it
knows the longest run ending there that some item contains. Runs of ``window`` words, and whole items that are shorter,
are hits. Items are held in blocks of at most ``MOST_WORDS`` words; each block is one automaton, and the documents pass
the blocks one after the other, so that no task holds more than one block's automaton at a time.
"""

from __future__ import annotations

import itertools
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark import cloudpickle
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Shipped, fresh, put_whole, scratch_path, shared_file

WINDOW = 10
#: Words of items in one automaton: the bound of what one pass broadcasts.
MOST_WORDS = 200_000
#: A document of which a larger share of words is hit is dropped; of others the hit spans are cut out.
MOST_COVERED = 0.5
#: Bytes of text that pass all blocks together where there are several, and rows whose words are held at a time.
GROUP_BYTES, ROWS = 1 << 25, 256

_WORD_BYTES = bytes(range(0x30, 0x3A)) + bytes(range(0x61, 0x7B)) + bytes(range(0x80, 0x100))
_TABLE = bytes(b + 32 if 0x41 <= b <= 0x5A else b if b in _WORD_BYTES else 32 for b in range(256))
_WORD = re.compile(rb"[0-9A-Za-z\x80-\xff]+")


def words_of(data: bytes) -> list[bytes]:
    """Words of a text's UTF-8 bytes with A-Z lowered."""
    return data.translate(_TABLE).split()


class ItemAutomaton:
    """Generalised suffix automaton over word numbers, with what each state tells about windows and short items."""

    def __init__(self, items: list[tuple[str, list[bytes]]], window: int = WINDOW):
        self.window, self.vocabulary = window, {}
        self.step: list[dict[int, int]] = [{}]
        self.length, self.link = [0], [-1]
        numbered = []
        for name, words in items:
            run = [self.vocabulary.setdefault(w, len(self.vocabulary)) for w in words]
            if run:
                numbered.append((name, run))
                last = 0
                for symbol in run:
                    last = self._append(last, symbol)
        self._annotate(numbered)

    def _append(self, last: int, symbol: int) -> int:
        known = self.step[last].get(symbol)
        if known is not None:
            return known if self.length[known] == self.length[last] + 1 else self._split(last, symbol, known)
        made = self._state(self.length[last] + 1)
        at = last
        while at != -1 and symbol not in self.step[at]:
            self.step[at][symbol] = made
            at = self.link[at]
        if at == -1:
            self.link[made] = 0
        else:
            below = self.step[at][symbol]
            self.link[made] = below if self.length[below] == self.length[at] + 1 else self._split(at, symbol, below)
        return made

    def _state(self, length: int) -> int:
        self.step.append({})
        self.length.append(length)
        self.link.append(0)
        return len(self.length) - 1

    def _split(self, at: int, symbol: int, old: int) -> int:
        """A copy of ``old`` for the shorter runs, which from now on stand apart from the longer ones."""
        copy = self._state(self.length[at] + 1)
        self.step[copy] = dict(self.step[old])
        self.link[copy] = self.link[old]
        self.link[old] = copy
        while at != -1 and self.step[at].get(symbol) == old:
            self.step[at][symbol] = copy
            at = self.link[at]
        return copy

    def _annotate(self, numbered: list[tuple[str, list[int]]]) -> None:
        order = sorted(range(1, len(self.length)), key=self.length.__getitem__)
        self.window_state = [-1] * len(self.length)  # the state of a run's last `window` words
        for s in order:
            if self.length[s] >= self.window:
                up = self.link[s]
                self.window_state[s] = s if self.length[up] < self.window else self.window_state[up]
        self.window_items: dict[int, set[str]] = {}
        whole: dict[tuple[int, int], set[str]] = {}  # state of a short item's words, their number -> names
        for name, run in numbered:
            s = 0
            for i, symbol in enumerate(run):
                s = self.step[s][symbol]
                if i + 1 >= self.window:
                    self.window_items.setdefault(self.window_state[s], set()).add(name)
            if len(run) < self.window:
                while self.length[self.link[s]] >= len(run):
                    s = self.link[s]
                whole.setdefault((s, len(run)), set()).add(name)
        self.short_here: list[list[tuple[int, set[str]]]] = [[] for _ in self.length]
        for (s, n), names in whole.items():
            self.short_here[s].append((n, names))
        self.short_up = [False] * len(self.length)
        for s in order:
            self.short_up[s] = bool(self.short_here[s]) or self.short_up[self.link[s]]

    def scan(self, words: list[bytes]) -> tuple[list[tuple[int, int]], set[str]]:
        """Merged hit spans (first word, word after the last) and the names of items with a hit."""
        spans: list[list[int]] = []
        names: set[str] = set()
        s = n = 0
        window, step, length, link, get = self.window, self.step, self.length, self.link, self.vocabulary.get
        for i, symbol in enumerate(map(get, words)):
            if symbol is None:
                s = n = 0
                continue
            after = step[s].get(symbol)
            while after is None and s:
                s = link[s]
                n = length[s]
                after = step[s].get(symbol)
            if after is None:
                s = n = 0
                continue
            s, n = after, n + 1
            reach = 0
            if n >= window:
                names |= self.window_items[self.window_state[s]]
                reach = window
            if self.short_up[s]:
                up = s
                while up:
                    for size, own in self.short_here[up]:
                        if size <= n:
                            names |= own
                            reach = max(reach, size)
                    up = link[up]
            if reach:
                start = i + 1 - reach
                while spans and spans[-1][1] >= start:
                    start = min(start, spans.pop()[0])
                spans.append([start, i + 1])
        return [(a, b) for a, b in spans], names


def _blocks(items: DataFrame, id_col: str, text_col: str, most: int) -> Iterator[list[tuple[str, list[bytes]]]]:
    """Blocks of items with at most ``most`` words each (or one item), streamed to the driver one at a time."""
    block, total = [], 0
    for r in items.select(F.col(id_col).cast("string").alias("i"), F.col(text_col).alias("t")).where("t is not null").toLocalIterator():
        words = words_of(r["t"].encode())
        if block and total + len(words) > most:
            yield block
            block, total = [], 0
        block.append((r["i"] if r["i"] is not None else "", words))
        total += len(words)
    if block:
        yield block


class Blocks:
    """The items' automata, one a block; tasks hold one at a time. A single one is broadcast, more lie in the shared folder."""

    def __init__(self, spark, items: DataFrame, id_col: str, text_col: str, window: int, most: int):
        self.alone, self.files = None, []
        found = _blocks(items, id_col, text_col, most)
        first, second = next(found, []), next(found, None)
        if second is None:
            self.alone = Shipped(spark, ItemAutomaton(first, window))
            return
        for i, block in enumerate(itertools.chain([first, second], found)):
            name = f"{scratch_path(spark, 'automaton')}/{i}"
            put_whole(name, [cloudpickle.dumps(ItemAutomaton(block, window))])
            self.files.append(name)

    def each(self) -> Iterator[ItemAutomaton]:
        if self.alone is not None:
            yield self.alone.value
        for name in self.files:
            system, path = shared_file(name)
            with system.open_input_stream(path) as f:
                yield cloudpickle.loads(f.read())

    def scan(self, texts: list[list[bytes]]) -> list[tuple[list[tuple[int, int]], set[str]]]:
        """Merged hit spans and item names of each text's words."""
        out: list[tuple[list[tuple[int, int]], set[str]]] = [([], set()) for _ in texts]
        for automaton in self.each():
            for i, words in enumerate(texts):
                spans, names = automaton.scan(words)
                if spans:
                    out[i] = (_merge(out[i][0] + spans), out[i][1] | names)
        return out


def _grouped(batches: Iterator[pa.RecordBatch], column: int, blocks: Blocks) -> Iterator[pa.RecordBatch]:
    """The batches, or where every block is read from a file, as few as hold GROUP_BYTES of text each."""
    if not blocks.files:
        yield from batches
        return
    held, size = [], 0
    for batch in batches:
        held.append(batch)
        size += batch.column(column).nbytes
        if size >= GROUP_BYTES:
            yield from pa.Table.from_batches(held).combine_chunks().to_batches()
            held, size = [], 0
    if held:
        yield from pa.Table.from_batches(held).combine_chunks().to_batches()


def _merge(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[list[int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]


def find_contamination(docs: DataFrame, items: DataFrame, text_col: str = "text", item_id: str = "item_id", item_text: str = "text", window: int = WINDOW, most_words: int = MOST_WORDS, blocks: Blocks | None = None) -> DataFrame:
    """Adds ``n_words``, ``hit_spans`` (word positions, end excluded) and ``hit_items`` (item names as sorted strings).

    A null or empty text has no words and no hits; null item texts and items without words are passed over; repeated
    items count once by name; with no items nothing is hit. Input columns named like an output column are replaced.
    """
    spark = docs.sparkSession
    base = fresh(docs.withColumn("__text", F.col(text_col)), "n_words", "hit_spans", "hit_items")
    out = base.withColumns({"n_words": F.lit(0).cast("long"), "hit_spans": F.array().cast("array<array<int>>"), "hit_items": F.array().cast("array<string>")})
    return out.mapInArrow(_pass(blocks or Blocks(spark, items, item_id, item_text, window, most_words)), out.schema).drop("__text")


def _pass(blocks: Blocks):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in _grouped(batches, -4, blocks):
            names = batch.schema.names
            at = {n: names.index(n) for n in ("__text", "n_words", "hit_spans", "hit_items")}
            for first in range(0, batch.num_rows, ROWS):
                part = batch.slice(first, ROWS) if not blocks.files else batch
                words = [words_of(t.as_buffer().to_pybytes()) if t.is_valid else [] for t in part.column(at["__text"])]
                found = blocks.scan(words)
                columns = list(part.columns)
                for n, values in (("n_words", [len(w) for w in words]), ("hit_spans", [[list(x) for x in s] for s, _ in found]), ("hit_items", [sorted(i) for _, i in found])):
                    columns[at[n]] = pa.array(values, part.schema.field(n).type)
                yield pa.RecordBatch.from_arrays(columns, schema=part.schema)
                if blocks.files:
                    break

    return run


def _cut(text: str, spans: list[tuple[int, int]]) -> str:
    """The text without the words of the spans; a line end stands where a span stood."""
    data = text.encode()
    at = [m.span() for m in _WORD.finditer(data)]
    out, last = [], 0
    for a, b in spans:
        out.append(data[last : at[a][0]])
        last = at[b - 1][1]
    out.append(data[last:])
    return b"\n".join(out).decode()


def decontaminate(docs: DataFrame, items: DataFrame, text_col: str = "text", count_col: str = "n_chars", most_covered: float = MOST_COVERED, window: int = WINDOW, most_words: int = MOST_WORDS, **names: str) -> DataFrame:
    """The documents without what the items share with them: rows with a larger share of hit words than ``most_covered``
    go, of others the hit spans are cut out (again, until nothing is hit, since a cut brings words together), and the
    character count is renewed. Columns and untouched rows stay as they are.

    A row without a text or a word is untouched; items without words are passed over; repeated rows are cut alike; other
    columns may have any names; with no items, or an empty table, nothing changes.
    """
    names = {"item_id": "item_id", "item_text": "text"} | names
    blocks = Blocks(docs.sparkSession, items, names["item_id"], names["item_text"], window, most_words)
    packed = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("packed_row"), F.col(text_col).alias("found_text"))
    found = find_contamination(packed, items, "found_text", blocks=blocks)
    hit_words = F.aggregate("hit_spans", F.lit(0), lambda acc, s: acc + s[1] - s[0])
    kept = found.where(hit_words <= F.lit(most_covered) * F.col("n_words"))
    kept = kept.select("packed_row", "found_text", "hit_spans").mapInArrow(_cutter(blocks), kept.select("packed_row", "found_text", "hit_spans").schema)
    touched = F.size("hit_spans") > 0
    new = {text_col: F.when(touched, F.col("found_text")).otherwise(F.col("packed_row")[text_col])}
    if count_col in docs.columns:
        new[count_col] = F.when(touched, F.length("found_text").cast(docs.schema[count_col].dataType)).otherwise(F.col("packed_row")[count_col])
    return kept.select(*[new.get(c, F.col("packed_row")[c]).alias(c) for c in docs.columns])


def _cutter(blocks: Blocks):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in _grouped(batches, 1, blocks):
            spans = [[tuple(x) for x in s] for s in batch.column(2).to_pylist()]
            texts: list[str | None] = [None] * batch.num_rows  # untouched texts stay in their row
            work = [i for i, s in enumerate(spans) if s]
            for i in work:
                texts[i] = batch.column(1)[i].as_py()
            while work:
                for i in work:
                    texts[i] = _cut(texts[i], spans[i])
                for i, (found, _) in zip(work, blocks.scan([words_of(texts[i].encode()) for i in work]), strict=True):
                    spans[i] = found
                work = [i for i in work if spans[i]]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, batch.schema.field(1).type), batch.column(2)], schema=batch.schema)

    return run
