"""Hierarchical packing of tokenised documents into sequences of several context sizes.

Each task tokenises and packs its own rows in one pass, so no ids are shuffled and nothing
depends on other tasks.  A document is cut into full longest windows; the rest is routed to the
least context size that holds it.  In every size, windows open with that size's own pieces and
their gaps take pieces of shorter sizes: the largest that fits, and, when none does, the head of
one.  Windows therefore end exactly full; only what remains of a task is padded.  Finished
sequences are dealt to step groups of even size and even attention cost.

Tokens come from a fixed public tokenizer.  It splits at white space first, so the ids of a text
are those of its white-space-free chunks in turn; each distinct chunk is tokenised once.
"""

from __future__ import annotations

import bisect
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gramloom.llm import bytekit as bk
from gramloom.llm.frames import ship

WINDOW = 2048
SIZES = (256, 512, 1024, 2048)
END_ID = 1
POOL = 4096
STEP_TOKENS = 64 * WINDOW
_CACHE_IDS = 12_000_000
_PLAIN = np.zeros(256, bool)
_PLAIN[[c for c in range(128) if chr(c).isalnum()]] = True
#: Bytes of A-Z, a-z and the letters of U+00C0 to U+00FF; other characters have a lead byte outside.
_LETTER = np.zeros(256, bool)
_LETTER[[*range(65, 91), *range(97, 123), 0xC3, *range(0x80, 0xC0)]] = True
_LETTER[[0x97, 0xB7]] = False
_MARK = np.zeros(256, bool)
_MARK[[ord(c) for c in '.,;:!?)"']] = True
_coders: dict[str, ChunkTokenizer] = {}  # of this worker process, shared by its tasks


class ChunkTokenizer:
    """Ids of texts, from ids of their distinct chunks."""

    def __init__(self, path: str) -> None:
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        vocabulary = self.tokenizer.get_vocab()
        self.closes = np.zeros(max(vocabulary.values()) + 1, bool)
        self.closes[[i for token, i in vocabulary.items() if token.endswith("</w>")]] = True
        self._reset()

    def _reset(self) -> None:
        self.known = np.zeros(0, np.uint64)  # sorted names, and where the ids of each are
        self.start = np.zeros(0, np.int64)
        self.count = np.zeros(0, np.int64)
        self.flat = np.zeros(1 << 20, np.uint32)
        self.used = 0

    def _learn(self, texts: list[bytes], letters: bool) -> tuple[np.ndarray, np.ndarray]:
        """Tokenise chunks as one text, with spaces between.

        A chunk of ``letters`` is one word, so it ends with the one token that closes a word, and no
        offsets are needed.  Else a token's offset tells whose it is.
        """
        joined = b" ".join(texts).decode()
        counts = None
        if letters:
            ids = np.array(self.tokenizer.encode_batch_fast([joined], add_special_tokens=False)[0].ids, np.uint32)
            closing = np.flatnonzero(self.closes[ids])
            if len(closing) == len(texts) and closing[-1] == len(ids) - 1:
                counts = np.diff(closing, prepend=-1)
        if counts is None:
            coded = self.tokenizer.encode(joined, add_special_tokens=False)
            ids = np.array(coded.ids, np.uint32)
            heads = np.cumsum([0, *(len(x.decode()) + 1 for x in texts[:-1])])
            token_at = np.fromiter((o[0] for o in coded.offsets), np.int64, len(ids))
            counts = np.bincount(np.searchsorted(heads, token_at, side="right") - 1, minlength=len(texts))
        n = len(ids)
        while self.used + n > len(self.flat):
            self.flat = np.concatenate([self.flat, np.zeros_like(self.flat)])
        self.flat[self.used : self.used + n] = ids
        starts = self.used + np.cumsum(counts) - counts
        self.used += n
        return starts, counts

    def encode(self, buf: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all rows in turn, ids per row)."""
        if self.used > _CACHE_IDS:
            self._reset()
        start, end, row = chunks(buf, offsets)
        names, at, inverse = np.unique(bk.span_hash(buf, start, end), return_index=True, return_inverse=True)
        place = np.searchsorted(self.known, names)
        fresh = np.flatnonzero((place == len(self.known)) | (np.append(self.known, np.uint64(0))[place] != names))
        if len(fresh):
            raw = buf.tobytes()
            odd = np.concatenate([[0], np.cumsum(~_LETTER[buf])])
            lows, highs = start[at[fresh]], end[at[fresh]]
            starts, counts = np.zeros((2, len(fresh)), np.int64)
            letters = odd[highs] == odd[lows]
            for kind in (True, False):
                of = np.flatnonzero(letters == kind)
                for part in (of[lo : lo + 4096] for lo in range(0, len(of), 4096)):
                    starts[part], counts[part] = self._learn([raw[lo:hi] for lo, hi in zip(lows[part].tolist(), highs[part].tolist(), strict=True)], kind)
            self.known, self.start, self.count = (np.insert(old, place[fresh], new) for old, new in ((self.known, names[fresh]), (self.start, starts), (self.count, counts)))
            place = np.searchsorted(self.known, names)
        counts = self.count[place][inverse]
        ends = np.cumsum(counts)
        total = int(ends[-1]) if len(ends) else 0
        ids = self.flat[np.repeat(self.start[place][inverse] - (ends - counts), counts) + np.arange(total)]
        return ids, np.bincount(row, weights=counts, minlength=len(offsets) - 1).astype(np.int64)


def chunks(buf: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start, end, row) of white-space-free chunks, cut also where a mark follows an ASCII letter or digit.

    The tokenizer always splits there, so the ids stay the same and fewer chunks differ.
    """
    start, end, _ = bk.words(buf, offsets)
    cut = np.flatnonzero(_PLAIN[buf[:-1]] & _MARK[buf[1:]]) + 1
    cut = cut[~np.isin(cut, offsets)]
    start, end = np.sort(np.concatenate([start, cut])), np.sort(np.concatenate([end, cut]))
    return start, end, np.searchsorted(offsets, start, side="right") - 1


class Packer:
    """Packs pieces (length, document, start) of one task."""

    def __init__(self, first_id: int, sizes: tuple[int, ...], pool: int) -> None:
        self.sizes, self.pool = sizes, pool
        self.next_id = self.next_step = first_id
        self.waiting: list[tuple[int, int, int]] = []  # ordered by length

    def add(self, doc: int, total: int) -> list[tuple]:
        top = self.sizes[-1]
        done = [[(doc, s, top)] for s in range(0, total - top + 1, top)]
        if rest := total % top:
            bisect.insort(self.waiting, (rest, doc, total - rest))
        out = self._deal(done) if done else []
        if len(self.waiting) >= self.pool:
            out += self._deal(self._pack())
        return out

    def _take(self, gap: int) -> list[tuple[int, int, int]]:
        """Pieces that fill ``gap`` exactly, or as far as they last."""
        taken = []
        while gap and self.waiting:
            i = bisect.bisect_right(self.waiting, (gap, 1 << 62, 0)) - 1
            if i >= 0:
                length, doc, start = self.waiting.pop(i)
            else:  # every piece is longer: cut the shortest
                whole, doc, start = self.waiting.pop(0)
                length = gap
                bisect.insort(self.waiting, (whole - gap, doc, start + gap))
            taken.append((doc, start, length))
            gap -= length
        return taken

    def _pack(self, last: bool = False) -> list[list[tuple[int, int, int]]]:
        done = []
        for k in range(len(self.sizes) - 1, -1, -1):
            size, least = self.sizes[k], self.sizes[k - 1] if k else 0
            while self.waiting and self.waiting[-1][0] > least:
                length, doc, start = self.waiting.pop()
                window = [(doc, start, length), *self._take(size - length)]
                if sum(x[2] for x in window) < size:  # nothing is left to fill it
                    if last:
                        done.append(window)
                    else:
                        for doc, start, length in window:
                            bisect.insort(self.waiting, (length, doc, start))
                        return done
                else:
                    done.append(window)
        return done

    def finish(self) -> list[tuple]:
        """What is left: full windows of falling sizes, and one that is padded to the longest."""
        return self._deal(self._pack(last=True))

    def _deal(self, windows: list[list[tuple[int, int, int]]]) -> list[tuple]:
        """(document, start, length, sequence, offset, context size, step group) of each piece."""
        groups = max(1, round(sum(x[2] for w in windows for x in w) / STEP_TOKENS))
        cost = [(sum(x[2] * x[2] for x in w), i) for i, w in enumerate(windows)]
        step = {}
        for rank, (_, i) in enumerate(sorted(cost, reverse=True)):
            turn, place = divmod(rank, groups)
            step[i] = self.next_step + (place if turn % 2 == 0 else groups - 1 - place)
        out = []
        for i, window in enumerate(windows):
            offset = 0
            filled = sum(x[2] for x in window)
            context = filled if filled in self.sizes else self.sizes[-1]
            for doc, start, length in window:
                out.append((doc, start, length, self.next_id, offset, context, step[i]))
                offset += length
            self.next_id += 1
        self.next_step += groups if windows else 0
        return out


def _work(path: str | None, sizes: tuple[int, ...], pool: int, with_ids: bool):
    fields = [(c, pa.int64()) for c in ("id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "context", "step_group")]
    schema = pa.schema([*fields, *([("ids", pa.list_(pa.int32()))] if with_ids else [])])

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        where = path
        if where is None:
            from gramloom import _tokenizer_assets

            where = _tokenizer_assets.path("word_bpe_49k.json")
        coder = _coders.get(where) or _coders.setdefault(where, ChunkTokenizer(where))
        packer = Packer(TaskContext.get().partitionId() << 36, sizes, pool)
        held: dict[int, tuple] = {}  # rows with pieces still to place: id, ids, ids left
        row_no = 0

        def emit(pieces: list[tuple]) -> Iterator[pa.RecordBatch]:
            columns: list[list] = [[] for _ in fields]
            codes = []
            for row, start, length, sequence, offset, context, step in pieces:
                doc, ids, left = held[row]
                part = ids[start : start + length]
                values = (doc, start, length, zlib.crc32(part.tobytes()), len(ids), sequence, offset, context, step)
                for c, v in zip(columns, values, strict=True):
                    c.append(v)
                if with_ids:
                    codes.append(part.astype(np.int32))
                if left == length:
                    del held[row]
                else:
                    held[row] = (doc, ids, left - length)
            if pieces:
                yield pa.RecordBatch.from_arrays([*(pa.array(c, pa.int64()) for c in columns), *([pa.array(codes, pa.list_(pa.int32()))] if with_ids else [])], schema=schema)

        for batch in batches:
            docs = batch.column("id").to_pylist()
            for lo, hi, buf, offsets in bk.slices(batch.column("text")):
                ids, counts = coder.encode(buf, offsets)
                ready: list[tuple] = []
                at = 0
                for doc, n in zip(docs[lo:hi], counts.tolist(), strict=True):
                    own = np.empty(n + 1, "<u4")
                    own[:n] = ids[at : at + n]
                    own[n] = END_ID
                    at += n
                    held[row_no] = (doc, own, n + 1)
                    ready += packer.add(row_no, n + 1)
                    row_no += 1
                yield from emit(ready)
        yield from emit(packer.finish())

    return apply, ", ".join(f"{c} long" for c, _ in fields) + (", ids array<int>" if with_ids else "")


def pack(docs: DataFrame, *, tokenizer: str | None = None, sizes: tuple[int, ...] = SIZES, pool: int = POOL, with_ids: bool = False, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per piece of a packed document.

    (id_col, start, length, ids_crc32, doc_tokens, sequence_id, offset, context, step_group[, ids]).
    A document's ids are its tokens and then id 1, so null and empty texts are one id.  Every id lies
    in exactly one piece.  A sequence is ``context`` long and padded up to that if its pieces are
    shorter; at most a few per task are.  ``sizes`` must rise; pieces longer than the last are cut.
    Repeated rows are packed each for itself; null ids stay null.  Only the two named columns are
    read.  An empty table gives no rows.  ``pool`` bounds the pieces that wait in a task.
    """
    if list(sizes) != sorted(set(sizes)):
        raise ValueError("sizes must rise")
    ship(docs.sparkSession)
    apply, schema = _work(tokenizer, tuple(sizes), pool, with_ids)
    out = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text")).mapInArrow(apply, schema)
    return out.withColumnRenamed("id", id_col)
