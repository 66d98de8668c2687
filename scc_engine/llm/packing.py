"""Best-fit packing of tokenised documents into sequences by bin completion.

Packing needs nothing of a piece but its length, so the search works on how many pieces have each length, at most
`capacity` figures however many pieces there are. Its answer is a list of fillings, each with the number of
sequences that it is used for; pieces then find their places by rank within their length."""

from __future__ import annotations

import bisect
import itertools
import json
import os
import string
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from scc_engine.llm.common import give_back, kept, stage

CAPACITY = 4096
END = 1
#: Words whose ids a worker keeps, and parts of words.
CACHED_WORDS = 500_000

#: Characters of texts that are encoded at once, and of new words; the tokenizer takes some 200 bytes for each of the latter meanwhile.
TEXT_CHARS, WORD_CHARS = 1_000_000, 100_000


class _Encoder:
    """Texts to ids by the tokenizer, of which each worker has one, with the ids of words that it has seen.

    Words are what str.split() gives. The tokenizer neither joins nor changes anything across white space, so the ids of a
    text are those of its words in turn; texts with the four control characters that str.split() alone takes for
    white space are encoded whole. New words are encoded together, with a mark between them whose id tells them apart. Where the
    tokenizer lower-cases and never joins a letter or digit to punctuation, a word's ids are those of what precedes the punctuation at its
    end, in lower case, and of that punctuation, so these parts are what is encoded and kept as well."""

    MARK = "\x01"
    #: What a tokenizer does to a text before its model, if words may be taken apart.
    NORMAL, SPLIT = ["NFC", "Replace", "Lowercase"], r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer, self.known, self.parts = Tokenizer.from_file(path), {}, {}
        ids = self.tokenizer.encode(self.MARK, add_special_tokens=False).ids
        self.mark = ids[0] if len(ids) == 1 else None
        told = json.loads(self.tokenizer.to_str())
        steps = [x["type"] for x in (told["normalizer"] or {}).get("normalizers", [])]
        splits = [(x["type"], x.get("pattern", {}).get("Regex")) for x in (told["pre_tokenizer"] or {}).get("pretokenizers", [])]
        self.parted = steps == self.NORMAL and splits[:1] == [("Split", self.SPLIT)]

    def one_by_one(self, words: list[str]) -> dict[str, bytes]:
        return {w: array("I", e.ids).tobytes() for w, e in zip(words, self.tokenizer.encode_batch_fast(words, add_special_tokens=False), strict=True)}

    def encode_words(self, words: list[str]) -> dict[str, bytes]:
        if not words:
            return {}
        text = f" {self.MARK} ".join(words)
        if self.mark is None or text.count(self.MARK) >= len(words):
            return self.one_by_one(words)
        ids = np.array(self.tokenizer.encode_batch_fast([text], add_special_tokens=False)[0].ids, dtype="<u4")
        marks, raw = (np.flatnonzero(ids == self.mark) * 4).tolist(), ids.tobytes()
        if len(marks) != len(words) - 1:
            return self.one_by_one(words)
        return {w: raw[a:b] for w, a, b in zip(words, [0, *[x + 4 for x in marks]], [*marks, len(raw)], strict=True)}

    def taken_apart(self, word: str) -> tuple[str, str]:
        """Two words whose ids, one after the other, are the word's; the second may be empty. Only words of the first 256 characters are taken
        apart: these have one lower case and no marks that combine."""
        head = word.rstrip(string.punctuation)
        if head and head[-1].isalnum() and (word.isascii() or max(word) <= "\xff"):
            return head.lower(), word[len(head) :]
        return word, ""

    def encode_new(self, words: set[str]) -> dict[str, bytes]:
        if not self.parted:
            return self.encode_all(words)
        parts, apart = self.parts, {w: self.taken_apart(w) for w in words}
        full, got = len(parts) >= CACHED_WORDS, self.encode_all({x for two in apart.values() for x in two if x}.difference(parts))
        parts.update(got)
        parts[""] = b""
        out = {w: parts[a] + parts[b] for w, (a, b) in apart.items()}
        for x in got:
            if full or len(x) >= 64:
                del parts[x]
        return out

    def encode_all(self, words: set[str]) -> dict[str, bytes]:
        got = {}
        for some in _portions(list(words), WORD_CHARS):
            got |= self.encode_words(some)
        return got

    def __call__(self, texts: list[str]) -> list[bytes]:
        """The ids of each text, as little-endian 32-bit numbers."""
        known, odd = self.known, ("\x1c", "\x1d", "\x1e", "\x1f")
        whole = {i: array("I", self.tokenizer.encode(t, add_special_tokens=False).ids).tobytes() for i, t in enumerate(texts) if any(c in t for c in odd)}
        words = [[] if i in whole else t.split() for i, t in enumerate(texts)]
        full, got = len(known) >= CACHED_WORDS, self.encode_new(set().union(*words).difference(known))
        known.update(got)  # for this portion all of them, so that every word is looked up once
        out = [whole[i] if i in whole else b"".join(map(known.__getitem__, x)) for i, x in enumerate(words)]
        for w in got:
            if full or len(w) >= 64:
                del known[w]
        return out


def _encoder(path: str) -> _Encoder:
    return kept(f"packing {path}", lambda: _Encoder(path))


def _portions(texts: list[str], most: int = TEXT_CHARS) -> Iterator[list[str]]:
    """The texts in turn, so many at once as have that many characters, one at least."""
    some, chars = [], 0
    for text in texts:
        if some and chars + len(text) > most:
            yield some
            some, chars = [], 0
        some.append(text)
        chars += len(text)
    if some:
        yield some


PIECES = "doc_id bigint, piece int, start bigint, length bigint, ids_crc32 bigint"


def tokenise(docs: DataFrame, tokenizer: str, capacity: int = CAPACITY, end: int = END, with_ids: bool = False) -> DataFrame:
    """The pieces of all documents: doc_id, piece, start, length, ids_crc32 and, if asked for, ids.

    A null text is empty, and an empty text is one piece, the end id alone."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = _encoder(tokenizer)
        last = np.array([end], dtype="<u4").tobytes()
        for batch in batches:
            rows, ids = [], []
            texts = [x or "" for x in batch.column(1).to_pylist()]
            encoded = (x for portion in _portions(texts) for x in encode(portion))
            for doc_id, whole in zip(batch.column(0).to_pylist(), encoded, strict=True):
                whole += last
                for n, at in enumerate(range(0, len(whole), 4 * capacity)):
                    part = whole[at : at + 4 * capacity]
                    rows.append((doc_id, n, at // 4, len(part) // 4, zlib.crc32(part)))
                    if with_ids:
                        ids.append(np.frombuffer(part, dtype="<u4").astype(np.int32))
            types = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()]
            columns = [pa.array([r[i] for r in rows], t) for i, t in enumerate(types)]
            if with_ids:
                columns.append(pa.array(ids, pa.list_(pa.int32())))
            yield pa.RecordBatch.from_arrays(columns, [x.split()[0] for x in schema.split(", ")])
            give_back()

    schema = PIECES + (", ids array<int>" if with_ids else "")
    return docs.select("doc_id", "text").mapInArrow(run, schema)


def completions(room: int, lengths: list[int], counts: dict[int, int], steps: int) -> list[int]:
    """Of the fillings of `room`, one with the least waste. Branch and bound over items in falling order; the first
    descent, always the largest that fits, is the best-fit filling and the first incumbent. Branches end where a
    perfect filling is found, and a filling that leaves room for another item, or for a larger last item, is dominated and never
    reached."""
    best_waste, best = room, []
    stack = [(room, len(lengths), ())]
    while stack and steps > 0:
        left, top, chosen = stack.pop()
        steps -= 1
        if left < best_waste:
            best_waste, best = left, list(chosen)
            if not left:
                break
        at = min(bisect.bisect_right(lengths, left), top) - 1
        options = []
        while at >= 0 and len(options) < 6:
            item = lengths[at]
            if chosen.count(item) < counts[item]:
                # what can still be added below this item at best: no more than it takes to be worth a look
                if options and item * (left // item) < left - best_waste and lengths[0] > left - item:
                    break
                options.append((left - item, at + 1, (*chosen, item)))
            at -= 1
        stack += reversed(options)
    return best


def fillings(room: int, lengths: list[int], counts: dict[int, int]) -> Iterator[list[int]]:
    """All undominated fillings of `room`, those of least waste first. Which sums the lengths up to each one reach tells
    where to go, so no path is a dead end. A filling is dominated if a piece that is left would still fit, or fits in place of a
    smaller one."""
    usable = lengths[: bisect.bisect_right(lengths, room)]
    sums, mask = [1], (1 << (room + 1)) - 1
    for x in usable:
        reached, many, k = sums[-1], min(counts[x], room // x), 1
        while many > 0:
            reached |= (reached << (x * min(k, many))) & mask
            many, k = many - k, 2 * k
        sums.append(reached)

    def walk(left: int, top: int, chosen: list[int]) -> Iterator[list[int]]:
        if not left:
            yield chosen
            return
        for j in range(min(top, bisect.bisect_right(usable, left)), 0, -1):
            x = usable[j - 1]
            for k in range(min(counts[x], left // x), 0, -1):
                if sums[j - 1] >> (left - k * x) & 1:
                    yield from walk(left - k * x, j - 1, chosen + [x] * k)
            if not sums[j - 1] >> left & 1:
                return

    def dominated(chosen: list[int], waste: int) -> bool:
        for x in {0, *chosen}:
            for y in usable[bisect.bisect_right(usable, x) : bisect.bisect_right(usable, x + waste)]:
                if counts[y] > chosen.count(y):
                    return True
        return False

    for waste in range(room + 1):
        if sums[-1] >> (room - waste) & 1:
            for chosen in walk(room - waste, len(usable), []):
                if not waste or not dominated(chosen, waste):
                    yield chosen


def best_fit(histogram: dict[int, int], capacity: int = CAPACITY) -> list[tuple[list[int], int]]:
    """Best fit in falling order, as fillings and how many sequences have each; sequences that are alike are filled together."""
    groups: list[tuple[int, list[int], int]] = []  # room, filling, sequences; by room
    for x in sorted(histogram, reverse=True):
        n = histogram[x]
        while n > 0:
            at = bisect.bisect_left(groups, x, key=lambda g: g[0])
            if at == len(groups):
                groups.append((capacity, [], -(-n // (capacity // x))))
            room, filling, times = groups.pop(at)
            k = min(room // x, n)
            used = min(times, n // k)
            n -= k * used
            for group in ((room - k * x, filling + [x] * k, used), (room, filling, times - used)):
                if group[2]:
                    bisect.insort(groups, group, key=lambda g: g[0])
    return [(filling, times) for _, filling, times in groups if filling]


def one_filling_a_turn(histogram: dict[int, int], capacity: int = CAPACITY, steps: int = 400) -> list[tuple[list[int], int]]:
    """A packing without branches between fillings: the first that completions() finds, as often as there are pieces for it."""
    counts = {k: n for k, n in histogram.items() if n > 0}
    lengths, out = sorted(counts), []
    while lengths:
        first = lengths[-1]
        counts[first] -= 1
        filling = [first, *completions(capacity - first, lengths, counts, steps)]
        counts[first] += 1
        uses = {x: filling.count(x) for x in filling}
        times = min(counts[x] // n for x, n in uses.items())
        for x, n in uses.items():
            counts[x] -= n * times
            if not counts[x]:
                del counts[x]
                del lengths[bisect.bisect_left(lengths, x)]
        out.append((filling, times))
    return out


def lower_bound(histogram: dict[int, int], capacity: int = CAPACITY) -> int:
    """Sequences that any packing needs: pieces over half go one to a sequence, and those of at least k, for any k, only into what
    is left beside pieces of at most capacity - k."""
    lengths = np.array(sorted(histogram), dtype=np.int64)
    many = np.array([histogram[x] for x in lengths.tolist()], dtype=np.int64)
    n, size = np.concatenate([[0], np.cumsum(many)]), np.concatenate([[0], np.cumsum(many * lengths)])
    half = np.searchsorted(lengths, capacity // 2, "right")
    k = np.concatenate([[0], lengths[:half]])
    low, high = np.searchsorted(lengths, k), np.searchsorted(lengths, capacity - k, "right")
    beside = (n[high] - n[half]) * capacity - (size[high] - size[half])
    return int((n[-1] - n[half] + np.maximum(0, -(-(size[half] - size[low] - beside) // capacity))).max())


def bin_completion(histogram: dict[int, int], capacity: int = CAPACITY, steps: int = 400, tries: int = 2_000) -> list[tuple[list[int], int]]:
    """[(lengths of a filling, how many sequences have it)]: packs `histogram`'s pieces, by length, into few sequences.

    Branch and bound: each turn fills up the sequence of the largest piece that is left, by any undominated filling, and uses it
    as often as there are pieces for it or, in later branches, less often. The first incumbent is the better of the best-fit packing
    and of one that takes the first good filling each turn. A branch ends
    where its waste, or the lower bound of what is left, leaves no hope for a sequence less. The search ends at the lower bound,
    when nothing is left to branch on, or `tries` turns after the first dead end; only then may the result not be the best."""
    counts = {k: n for k, n in histogram.items() if n > 0}
    total, bound = sum(k * n for k, n in counts.items()), lower_bound(counts, capacity)
    best = min(best_fit(counts, capacity), one_filling_a_turn(counts, capacity, steps), key=lambda packing: sum(n for _, n in packing))
    fewest = sum(n for _, n in best)
    lengths = sorted(counts)

    def options() -> Iterator[tuple[list[int], int]]:
        first = lengths[-1]
        now, mine = dict(counts), list(lengths)
        now[first] -= 1
        quick = completions(capacity - first, mine, now, steps)
        for rest in itertools.chain([quick] if first + sum(quick) == capacity else [], fillings(capacity - first, mine, now)):
            filling = [first, *rest]
            times = min((now[x] + (x == first)) // filling.count(x) for x in set(filling))
            while times:
                yield filling, times
                times //= 2

    def take(filling: list[int], times: int) -> None:
        for x in set(filling):
            if x not in counts:
                bisect.insort(lengths, x)
            counts[x] = counts.get(x, 0) - filling.count(x) * times
            if not counts[x]:
                del counts[x]
                del lengths[bisect.bisect_left(lengths, x)]

    path: list[tuple[list[int], int]] = []
    branches, used, waste, ended = [options()] if counts else [], 0, 0, False
    while branches and fewest > bound and tries > 0:
        step = next(branches[-1], None)
        tries -= ended
        if step is not None:
            filling, times = step
            lost = (capacity - sum(filling)) * times
            if waste + lost > (fewest - 1) * capacity - total:
                ended = True
                if times == 1:  # later fillings waste as much or more
                    branches[-1] = iter(())
                continue
            take(filling, times)
            path.append(step)
            used, waste = used + times, waste + lost
            if counts and used + lower_bound(counts, capacity) < fewest:
                branches.append(options())
                continue
            if not counts:
                best, fewest = list(path), used
            ended = True
        else:
            branches.pop()
        if path:
            filling, times = path.pop()
            take(filling, -times)
            used, waste = used - times, waste - (capacity - sum(filling)) * times
    return best


def slots(fillings: list[tuple[list[int], int]]) -> list[tuple[int, int, int, int, int]]:
    """(length, first rank, times, first sequence, offset) of each place in each filling: the piece with rank first + i
    of its length, i below times, goes to sequence first sequence + i at that offset."""
    out, sequence, ranks = [], 0, {}
    for filling, times in fillings:
        offset = 0
        for x in filling:
            out.append((x, ranks.get(x, 0), times, sequence, offset))
            ranks[x] = ranks.get(x, 0) + times
            offset += x
        sequence += times
    return out


def pack(pieces: DataFrame, capacity: int = CAPACITY, rows_per_task: int = 50_000) -> DataFrame:
    """pieces, with sequence_id and offset. Lengths must be between 1 and capacity.

    Edge cases: rows that are the same get places of their own; an empty table gives no rows; columns of the pieces
    pass through. The order of equal lengths is by hash of doc_id and piece, so reruns agree.
    """
    spark = pieces.sparkSession
    rows = pieces.withColumn("__hash", F.xxhash64("doc_id", "piece"))
    many = rows.count()
    parts = max(1, many // rows_per_task)
    rows = rows.withColumn("__part", F.pmod("__hash", F.lit(parts)))
    sums = stage(rows.groupBy("length", "__part").agg(F.count(F.lit(1)).alias("n")), "lengths")
    histogram = {r["length"]: r["n"] for r in sums.groupBy("length").agg(F.sum("n").alias("n")).collect()}  # capacity rows at most
    assert not histogram or 0 < min(histogram) <= max(histogram) <= capacity, "a piece is empty or too long"
    places = slots(bin_completion(histogram, capacity))
    slot = spark.createDataFrame(places or [(0, 0, 0, 0, 0)], "length bigint, __first bigint, __times bigint, __sequence bigint, offset bigint")
    ahead = sums.withColumn("__ahead", F.sum("n").over(Window.partitionBy("length").orderBy("__part")) - F.col("n")).drop("n")
    within = Window.partitionBy("length", "__part").orderBy("__hash", "doc_id", "piece")
    rows = rows.join(ahead, ["length", "__part"]).withColumn("__rank", F.col("__ahead") + F.row_number().over(within) - 1)
    fits = (F.col("__rank") >= F.col("__first")) & (F.col("__rank") < F.col("__first") + F.col("__times"))
    rows = rows.join(F.broadcast(slot.withColumnRenamed("length", "__length")), (F.col("length") == F.col("__length")) & fits)  # a place for each length and turn at most
    rows = rows.withColumn("sequence_id", F.col("__sequence") + F.col("__rank") - F.col("__first"))
    return rows.select(*pieces.columns, "sequence_id", "offset")


def pack_documents(docs: DataFrame, tokenizer: str, capacity: int = CAPACITY, end: int = END, with_ids: bool = False) -> DataFrame:
    """Tokenises all documents, cuts those over capacity, and packs the pieces."""
    return pack(stage(tokenise(docs, tokenizer, capacity, end, with_ids), "pieces"), capacity)


def sequences(packed: DataFrame) -> DataFrame:
    """sequence_id, ids and bounds (where each piece starts) of each sequence, from pieces with ids: a sequence
    has no more than its capacity of tokens, so no group is large."""
    parts = F.sort_array(F.collect_list(F.struct("offset", "ids")))
    return packed.groupBy("sequence_id").agg(parts.alias("p")).select("sequence_id", F.flatten(F.col("p.ids")).alias("ids"), F.col("p.offset").alias("bounds"))
