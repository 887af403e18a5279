"""Packing token streams into sequences by order-preserving dynamic programming.

Each task packs the documents of its own input split in the order in which they stand there (no
shuffle). The stream of their ids is cut at document ends, sentence ends and, where neither
comes for ``gap`` ids, at further positions. A window of n ids costs its padding (``length`` - n,
or nothing when n is a power of two), ``open_cost`` for being another sequence, and a truncation
penalty by the kind of boundary at which it ends. As padding is linear in the window's two ends,
the best predecessor within reach is the head of a queue that stays monotone in cost plus
position; windows of a power of two are looked up by position. So a boundary is handled in
amortised constant time.

The programme runs along the whole stream: queue and costs go on from batch to batch, and a window is
written as soon as all paths that can still become the best one share it. The result is the optimum
of the task's whole stream, whatever its batches; only what no path has settled yet is held.

Ids come from a public tokenizer file (its path is a parameter), which cuts words at white space
and at changes of letters, digits and signs. Arrow finds the distinct words of a batch; a bounded
cache holds their ids, so that the library sees a word once. Texts that hold special tokens or unusual
characters go to the library whole.

Defined results: a null or empty text is a document of one id, the closing one. Rows that repeat
are packed each. Null doc_ids are kept. A text of any length is packed whole, over as many sequences
as it needs. Of windows that cost the same the one found first (the longest) is taken, so results repeat
for the same splits. Extra columns are ignored, whatever their names. An empty table gives no sequences.
"""

from __future__ import annotations

import zlib
from collections import deque

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame

from topictree.llm import kernel

SCHEMA = "doc_id bigint, start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint, sequence_id bigint, offset bigint"
DOC_END, SENTENCE_END, WORD_END = 0.0, 1.0, 24.0
CACHE = 600_000  # words and pieces whose ids are held
PIECES = r"'s|'t|'re|'ve|'m|'ll|'d|\p{L}+|\p{N}|[^\s\p{L}\p{N}]+"
#: Special tokens, separators on which libraries differ, letters whose lower case is longer, and all beyond Latin letters and common signs.
UNUSUAL = r"<\||[\x00\x1c-\x1f\x{85}\x{130}]|[^\x{0}-\x{24f}\x{2010}-\x{2027}\x{20ac}]"


def _byte_signs() -> dict[int, str]:
    """The printable sign by which a byte-level vocabulary writes each byte."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    other = [b for b in range(256) if b not in plain]
    return {b: chr(b) for b in plain} | {b: chr(256 + k) for k, b in enumerate(other)}


BYTE_SIGNS = _byte_signs()


class WordIds:
    """Ids of texts under a word-level BPE whose words all end in a marked piece."""

    def __init__(self, tokenizer: str, end_id: int):
        import regex
        from tokenizers import Tokenizer

        self.tok, self.pieces, self.end_id = Tokenizer.from_file(tokenizer), regex.compile(PIECES).findall, end_id
        vocab = self.tok.get_vocab()
        self.closes = np.zeros(max(vocab.values()) + 1, dtype=bool)
        self.sentence = self.closes.copy()
        for piece, k in vocab.items():
            if piece.endswith("</w>"):
                self.closes[k] = True
                body = piece[:-4]
                self.sentence[k] = bool(body) and set(body) <= set(".!?\"')*#%&$") and any(c in ".!?" for c in body)
        self.forget()

    def forget(self) -> None:
        """Starts the cache anew: entry 0 is the closing id, entry 1 nothing."""
        self.known, self.parts, self.used = {"": 1}, {}, 1
        self.pool, self.start, self.size = np.full(1 << 16, self.end_id, dtype="<u4"), np.zeros(1 << 12, dtype=np.int64), np.zeros(1 << 12, dtype=np.int64)
        self.size[0], self.entries = 1, 2

    def whole(self, text: str) -> np.ndarray:
        return np.array(self.tok.encode(text, add_special_tokens=False).ids, dtype="<u4")

    def store(self, ids: np.ndarray, sizes: np.ndarray) -> int:
        """Appends entries that follow one another in ``ids``; the number of the first one."""
        first, n = self.entries, len(sizes)
        if self.used + len(ids) > len(self.pool):
            self.pool = np.concatenate((self.pool, np.zeros(max(len(self.pool), len(ids)), dtype="<u4")))
        if first + n > len(self.start):
            more = np.zeros(max(len(self.start), n), dtype=np.int64)
            self.start, self.size = np.concatenate((self.start, more)), np.concatenate((self.size, more))
        self.pool[self.used : self.used + len(ids)] = ids
        self.size[first : first + n] = sizes
        self.start[first : first + n] = self.used + np.cumsum(sizes) - sizes
        self.used, self.entries = self.used + len(ids), first + n
        return first

    def learn(self, new: list[str]) -> None:
        """Entries of words from those of their pieces; the library's model sees a piece once."""
        counts = pc.count_substring_regex(pa.array(new, pa.string()), PIECES).to_numpy()
        pieces = pa.array(self.pieces(" ".join(new)), pa.string()).dictionary_encode()
        if len(pieces) != counts.sum():  # a word that the two expressions cut differently
            ids = [self.whole(w) for w in new]
            first = self.store(np.concatenate(ids), np.array([len(x) for x in ids]))
        else:
            every = pieces.dictionary.to_pylist()
            unseen = [w for w in every if w not in self.parts]
            if unseen:
                ids = [[t.id for t in self.tok.model.tokenize(w if w.isascii() else w.encode().decode("latin-1").translate(BYTE_SIGNS))] for w in unseen]
                first = self.store(np.array([k for x in ids for k in x], dtype="<u4"), np.array([len(x) for x in ids]))
                self.parts.update(zip(unseen, range(first, first + len(unseen)), strict=True))
            entry = np.fromiter(map(self.parts.__getitem__, every), np.int64, len(every))[pieces.indices.to_numpy()]
            ids, upto = self.gather(entry)
            first = self.store(ids, np.diff(np.append(0, upto)[np.append(0, np.cumsum(counts))]))
        self.known.update(zip(new, range(first, first + len(new)), strict=True))

    def gather(self, entry: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The ids of entries one after another, and where each one ends."""
        size, start = self.size[entry], self.start[entry]
        upto = np.cumsum(size)
        return self.pool[np.repeat(start - (upto - size), size) + np.arange(upto[-1] if len(upto) else 0)], upto

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """All ids of all texts, each closed by the closing id, and the end of each text among them."""
        n = len(texts)
        odd = np.flatnonzero(pc.match_substring_regex(texts, UNUSUAL).to_numpy(zero_copy_only=False))
        plain = texts if not len(odd) else pc.if_else(pa.array(np.isin(np.arange(n), odd)), "", texts)
        lists = pc.utf8_split_whitespace(pc.utf8_lower(plain))
        words = lists.flatten().dictionary_encode()
        if self.entries > CACHE:
            self.forget()
        every = words.dictionary.to_pylist()
        new = [w for w in every if w not in self.known]
        if new:
            self.learn(new)
        entry = np.fromiter(map(self.known.__getitem__, every), np.int64, len(every))[words.indices.to_numpy()] if len(every) else np.zeros(0, dtype=np.int64)
        after = lists.offsets.to_numpy()[1:] - lists.offsets.to_numpy()[0]
        held = self.used, self.entries
        extra, at = np.zeros(n, dtype=np.int64), after
        if len(odd):  # entries for this call only
            ids = [self.whole(texts[int(k)].as_py()) for k in odd]
            first = self.store(np.concatenate(ids), np.array([len(x) for x in ids]))
            extra = np.insert(extra, odd, np.arange(first, first + len(odd)))
            at = np.insert(at, odd, after[odd])
        entry = np.insert(entry, at, extra)
        ids, upto = self.gather(entry)
        self.used, self.entries = held
        return ids, upto[entry == 0]


class Cutter:
    """Boundaries in rising order, with their penalties, to windows of least cost; keeps what isn't settled."""

    def __init__(self, length: int, open_cost: float):
        self.length, self.open_cost = length, open_cost
        self.pos, self.best, self.back = [0], [0.0], [0]
        self.queue: deque[tuple[float, int]] = deque([(0.0, 0)])
        self.powers = [1 << k for k in range(length.bit_length()) if 1 << k <= length]

    def push(self, positions: np.ndarray, penalty: np.ndarray) -> None:
        """Neighbouring boundaries must be at most ``length`` apart."""
        if not len(positions):
            return
        pos, best, back, queue, length = self.pos, self.best, self.back, self.queue, self.length
        first = len(pos)
        places = np.concatenate((np.array(pos, dtype=np.int64), positions))
        at = [np.searchsorted(places, positions - n) for n in self.powers]  # predecessors at the distance of a power of two
        hit = [np.flatnonzero(places[k] == positions - n) for k, n in zip(at, self.powers, strict=True)]
        whose, them = np.concatenate(hit), np.concatenate([k[j] for k, j in zip(at, hit, strict=True)])
        order = np.argsort(whose, kind="stable")
        whose, them, x = [*(whose[order] + first).tolist(), -1], them[order].tolist(), 0
        for j, (p, extra) in enumerate(zip(positions.tolist(), penalty.tolist(), strict=True), first):
            while pos[queue[0][1]] < p - length:
                queue.popleft()
            cost, i = queue[0]
            cost += length - p
            while whose[x] == j:
                if best[them[x]] < cost:
                    cost, i = best[them[x]], them[x]
                x += 1
            cost += self.open_cost + extra
            pos.append(p)
            best.append(cost)
            back.append(i)
            key = cost + p
            while queue and queue[-1][0] >= key:
                queue.pop()
            queue.append((key, j))

    def settled(self, last: bool) -> list[int]:
        """Ends of the windows that all paths share that can still win; with ``last`` of the best path."""
        pos, back = self.pos, self.back
        k = len(pos) - 1
        if not last:
            live = [p >= pos[-1] - self.length for p in pos]
            n = sum(live)
            while n > 1:
                live[k] = False
                n -= 1
                if not live[back[k]]:
                    live[back[k]] = True
                    n += 1
                k -= 1
                while not live[k]:
                    k -= 1
        ends, j = [], k
        while j:
            ends.append(pos[j])
            j = back[j]
        if k:
            self.pos, self.best, self.back = pos[k:], self.best[k:], [max(0, b - k) for b in back[k:]]
            self.queue = deque((key, i - k) for key, i in self.queue if i >= k)
        return ends[::-1]


class Packer:
    """Takes documents in order, gives pieces of sequences as columns."""

    def __init__(self, sentence: np.ndarray, length: int, gap: int, open_cost: float, base: int):
        if not 4 <= gap < length:
            raise ValueError("gap is at least 4 and less than length")
        self.sentence, self.length, self.gap, self.base = sentence, length, gap, base
        self.cutter, self.ids, self.at = Cutter(length, open_cost), np.zeros(0, dtype="<u4"), 0  # at: the stream's position of ids[0]
        self.marks, self.penalty = np.zeros(0, dtype=np.int64), np.zeros(0)
        self.ends, self.starts, self.keys, self.void = np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64), np.zeros(0, dtype=bool)

    def add(self, ids: np.ndarray, ends: np.ndarray, keys: np.ndarray, void: np.ndarray) -> list[np.ndarray]:
        """Documents one after another in ``ids``, each up to its end."""
        if len(ends):
            base = self.at + len(self.ids)
            penalty = np.where(self.sentence[ids], SENTENCE_END, np.inf)
            penalty[ends - 1] = DOC_END
            here = np.flatnonzero(np.isfinite(penalty))
            self.marks, self.penalty = np.concatenate((self.marks, here + 1 + base)), np.concatenate((self.penalty, penalty[here]))
            self.ids = np.concatenate((self.ids, ids))
            self.starts, self.ends = np.concatenate((self.starts, [base], ends[:-1] + base)), np.concatenate((self.ends, ends + base))
            self.keys, self.void = np.concatenate((self.keys, keys)), np.concatenate((self.void, void))
        return self.place(False)

    def boundaries(self, last: bool) -> tuple[np.ndarray, np.ndarray]:
        """What comes next for the cutter; the last ``length`` ids wait, as the stream's very end may be cut anywhere."""
        end, done = self.at + len(self.ids), self.cutter.pos[-1]
        limit = end if last else end - self.length
        edge = np.concatenate(([done], self.marks, [end]))
        step, more = self.gap // 4, []
        for k in np.flatnonzero(np.diff(edge) > self.gap).tolist():
            more.append(np.arange(edge[k] + step, edge[k + 1], step))
        if last:
            more.append(np.arange(max(done + 1, end - self.length), end))
        extra = np.setdiff1d(np.concatenate(more), self.marks) if more else np.zeros(0, dtype=np.int64)
        positions, penalty = np.concatenate((self.marks, extra)), np.concatenate((self.penalty, np.full(len(extra), WORD_END)))
        order = np.argsort(positions, kind="stable")
        positions, penalty = positions[order], penalty[order]
        now = np.searchsorted(positions, limit, "right")
        seen = np.searchsorted(self.marks, limit, "right")
        self.marks, self.penalty = self.marks[seen:], self.penalty[seen:]
        return positions[:now], penalty[:now]

    def place(self, last: bool) -> list[np.ndarray]:
        self.cutter.push(*self.boundaries(last))
        ends = np.array(self.cutter.settled(last), dtype=np.int64)
        if not len(ends):
            return []
        done = np.searchsorted(self.ends, ends[-1], "right")
        cut = np.union1d(ends, self.ends[:done])
        first = np.concatenate(([self.at], cut[:-1]))
        doc, window = np.searchsorted(self.ends, first, "right"), np.searchsorted(ends, first, "right")
        opened = np.concatenate(([self.at], ends[:-1]))
        raw, crc = memoryview(self.ids).cast("B"), zlib.crc32
        sums = np.array([crc(raw[4 * a : 4 * b]) for a, b in zip((first - self.at).tolist(), (cut - self.at).tolist(), strict=True)], dtype=np.int64)
        out = [self.keys[doc], self.void[doc], first - self.starts[doc], cut - first, sums, self.ends[doc] - self.starts[doc], self.base + window, first - opened[window]]
        self.base += len(ends)
        self.ids, self.at = self.ids[ends[-1] - self.at :].copy(), int(ends[-1])
        self.starts, self.ends, self.keys, self.void = self.starts[done:], self.ends[done:], self.keys[done:], self.void[done:]
        return out


def packed(docs: DataFrame, *, tokenizer: str, end_id: int, length: int = 4096, gap: int = 256, open_cost: float = 24.0, chars: int = 4_000_000) -> DataFrame:
    """Pieces of documents in sequences of at most ``length`` ids. ``tokenizer``: a file that every executor has."""
    names = [x.split()[0] for x in SCHEMA.split(", ")]
    names.insert(1, "void")

    def run(batches):
        words = WordIds(tokenizer, end_id)
        packer = Packer(words.sentence, length, gap, open_cost, TaskContext.get().partitionId() << 40)

        def table(columns):
            return pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names)

        for batch in batches:
            keys, void, texts = batch.column(0).to_numpy(), batch.column(1).to_numpy(zero_copy_only=False), batch.column(2)
            size = np.cumsum(pc.binary_length(texts).to_numpy())
            lo = 0
            while lo < len(texts):  # about ``chars`` bytes at a time; a longer text alone
                hi = max(lo + 1, int(np.searchsorted(size, (size[lo - 1] if lo else 0) + chars, "right")))
                out = packer.add(*words.encode(texts.slice(lo, hi - lo)), keys[lo:hi], void[lo:hi])
                lo = hi
                if out:
                    yield table(out)
        out = packer.place(True)
        if out:
            yield table(out)

    rows = kernel.plain_rows(docs, "doc_id", "text")
    return kernel.with_nulls(rows.mapInArrow(run, "void boolean, ".join(SCHEMA.split(", ", 1)).replace("bigintvoid", "bigint, void")), "doc_id")


def public_tokenizer() -> dict:
    """The contract's tokenizer file, by its public package, and the closing id."""
    from topictree import _tokenizer_assets

    return {"tokenizer": str(_tokenizer_assets.path("word_bpe_49k.json")), "end_id": 2}


def op4_packing(spark, sf_dir: str) -> DataFrame:
    """All documents in sequences of at most 4096 ids."""
    return packed(spark.read.parquet(f"{sf_dir}/documents.parquet"), **public_tokenizer())
