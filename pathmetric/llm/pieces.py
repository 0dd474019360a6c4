"""SentencePiece encoding and decoding: a batched Viterbi pass over equal-length words.

For a byte-pair vocabulary the sum of piece scores does not give the library's pieces (about half of
the words differ), so a path scores otherwise: 1 if merging would leave every border in it alone, else 0.
At each position all pieces that end there are probed and scored for all words at once, and the maximum's
backpointer is stored.  A path of score 1 is the only one to its position, and equals the library's.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql.types import ArrayType, BooleanType, IntegerType, StringType, StructField, StructType

from .textops import mix, slices

#: Where the public vocabulary lies by default: the file's name in the folder of public tokenizers.
MODEL_FILE = "/opt/tokenizers/piece_bpe_32k.model"
#: Words remembered per task, slots of the border cache, and characters segmented at once.
MEMORY_WORDS, BORDER_SLOTS, BATCH_CHARS = 300_000, 1 << 20, 1 << 17
#: Lengths that words are filled up to, so that words of like length advance together.
LENGTHS = np.array([4, 8, 12, 16, 24, 32, 48, 64, 96, 128])
#: Longer words are cut in windows of so many characters that overlap in two fifths; widened where no common border joins them.
WINDOW, WIDER = 160, 8

SPACE = 0x2581
_B = np.uint64(0xC2B2AE3D27D4EB4F)


@dataclass
class Vocabulary:
    """Piece tables, small and bounded by the vocabulary: they are broadcast."""

    pieces: list[str]
    rank: np.ndarray
    byte_id: np.ndarray
    unknown: int
    keys: np.ndarray = field(default=None)  # sorted hashes of the pieces that merging can make
    ids: np.ndarray = field(default=None)
    left: np.ndarray = field(default=None)  # the two parts that make a piece; itself for one character
    right: np.ndarray = field(default=None)
    pair_keys: np.ndarray = field(default=None)
    pair_ids: np.ndarray = field(default=None)
    longest: int = 1

    def characters(self) -> np.ndarray:
        known = np.zeros(0x110000, bool)
        known[[ord(p) for p in self.pieces if len(p) == 1 and self.rank_of(p) >= 0]] = True
        return known

    def rank_of(self, piece: str) -> int:
        k = self._index.get(piece, -1)
        return int(self.rank[k]) if k >= 0 else -1

    def __post_init__(self):
        self._index = {p: k for k, p in enumerate(self.pieces) if self.rank[k] >= 0}
        if self.keys is None:
            self._build()

    def _build(self):
        n = len(self.pieces)
        self.left, self.right = np.arange(n), np.arange(n)
        good = []
        for p, k in self._index.items():
            if len(p) == 1:
                good.append(k)
            elif not set(p) == {chr(SPACE)}:
                last = merge_word(p, self._index, self.rank, stop_at=k)
                if last is not None:
                    self.left[k], self.right[k] = last
                    good.append(k)
        key = np.array([span_key(np.array([ord(c) for c in self.pieces[k]], np.uint64)) for k in good], np.uint64)
        order = np.argsort(key)
        self.keys, self.ids = key[order], np.array(good, np.int64)[order]
        self.longest = max(len(self.pieces[k]) for k in good)
        two = np.array([k for k in good if len(self.pieces[k]) > 1], np.int64)
        pair = (self.left[two].astype(np.uint64) << np.uint64(32)) | self.right[two].astype(np.uint64)
        order = np.argsort(pair)
        self.pair_keys, self.pair_ids = pair[order], two[order]

    @classmethod
    def load(cls, path: str = MODEL_FILE) -> Vocabulary:
        import sentencepiece

        m = sentencepiece.SentencePieceProcessor(model_file=path)
        n = m.vocab_size()
        plain = [not (m.is_control(k) or m.is_byte(k) or m.is_unknown(k) or m.is_unused(k)) for k in range(n)]
        score = np.array([m.get_score(k) for k in range(n)])
        rank = np.where(plain, np.argsort(np.argsort(-score, kind="stable"), kind="stable"), -1)
        # Pieces of one score merge from left to right alike.
        _, tie = np.unique(-score, return_inverse=True)
        rank = np.where(rank >= 0, tie, -1)
        bytes_ = np.array([m.piece_to_id(f"<0x{b:02X}>") for b in range(256)])
        return cls([m.id_to_piece(k) for k in range(n)], rank, bytes_, m.unk_id())


def merge_word(word: str, index: dict, rank: np.ndarray, stop_at: int | None = None):
    """Merge by rank, leftmost first.  With ``stop_at``: the parts whose merge makes that piece of the whole word."""
    parts = list(word)
    while len(parts) > 1:
        best, at = None, -1
        for i in range(len(parts) - 1):
            k = index.get(parts[i] + parts[i + 1])
            if k is not None and (best is None or rank[k] < best):
                best, at = rank[k], i
        if best is None:
            break
        if stop_at is not None and len(parts) == 2:
            return index[parts[0]], index[parts[1]]
        parts[at : at + 2] = [parts[at] + parts[at + 1]]
    return None if stop_at is not None else [index[p] for p in parts]


def span_key(codes: np.ndarray) -> np.uint64:
    h = np.uint64(0)
    with np.errstate(over="ignore"):
        for c in codes:
            h = h * _B + np.uint64(c) + np.uint64(1)
    return mix(np.array([h], np.uint64))[0]


class Pieces:
    """Piece ids of numbered words, added group by group; a word added again is replaced."""

    def __init__(self, n: int):
        self.at, self.count = np.zeros(n, np.int64), np.zeros(n, np.int64)
        self.chunks, self.total = [np.zeros(0, np.int32)], 0

    def add(self, group: np.ndarray, flat: np.ndarray, count: np.ndarray) -> None:
        self.at[group] = self.total + np.cumsum(count) - count
        self.count[group] = count
        self.chunks.append(flat.astype(np.int32))
        self.total += len(flat)

    def _flat(self) -> np.ndarray:
        if len(self.chunks) > 1:
            self.chunks = [np.concatenate(self.chunks)]
        return self.chunks[0]

    def of(self, word: int) -> np.ndarray:
        at, flat = self.at[word], None
        for chunk in self.chunks:
            if at < len(chunk) or not self.count[word]:
                flat = chunk
                break
            at -= len(chunk)
        return flat[at : at + self.count[word]]

    def in_order(self) -> tuple[np.ndarray, np.ndarray]:
        before = np.cumsum(self.count) - self.count
        return self._flat()[np.repeat(self.at - before, self.count) + np.arange(self.count.sum())], self.count


class Segmenter:
    """Piece ids of words, with a bounded memory of words met before."""

    def __init__(self, vocab: Vocabulary):
        self.v = vocab
        self.known = vocab.characters()
        self.maybe = np.zeros(1 << 22, bool)
        self.maybe[vocab.keys >> np.uint64(42)] = True
        self.length = np.array([len(p) for p in vocab.pieces])
        self.space_runs = {len(p) for p in vocab._index if set(p) == {chr(SPACE)}}
        self.slot_key = np.full(BORDER_SLOTS, np.iinfo(np.uint64).max, np.uint64)
        self.slot_ok = np.zeros(BORDER_SLOTS, bool)
        self.forget()

    def forget(self):
        self.memory_key = np.zeros(0, np.uint64)
        self.memory_at = np.zeros(0, np.int64)
        self.memory_n = np.zeros(0, np.int64)
        self.flat = np.zeros(0, np.int32)

    def _find(self, key: np.ndarray) -> np.ndarray:
        """Piece of each hash, -1 for none."""
        out = np.full(len(key), -1, np.int64)
        hit = np.flatnonzero(self.maybe[key >> np.uint64(42)])
        at = np.minimum(np.searchsorted(self.v.keys, key[hit]), len(self.v.keys) - 1)
        same = self.v.keys[at] == key[hit]
        out[hit[same]] = self.v.ids[at[same]]
        return out

    def border_holds(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Whether merging leaves pieces ``a`` and ``b`` side by side."""
        key = (a.astype(np.uint64) << np.uint64(32)) | b.astype(np.uint64)
        slot = (mix(key) >> np.uint64(44)).astype(np.int64)
        out = self.slot_ok[slot]
        miss = np.flatnonzero(self.slot_key[slot] != key)
        if len(miss):
            fresh, back = np.unique(key[miss], return_inverse=True)
            ok = self._border(fresh)
            out[miss] = ok[back]
            self.slot_key[slot[miss]], self.slot_ok[slot[miss]] = key[miss], ok[back]
        return out

    def _border(self, key: np.ndarray) -> np.ndarray:
        """Undo the merges next to the border, latest first; no pair met on the way may merge earlier than that."""
        v, top = self.v, np.int64(1) << 40
        a, b = (key >> np.uint64(32)).astype(np.int64), (key & np.uint64(0xFFFFFFFF)).astype(np.int64)
        limit = np.full(len(key), top)
        out = np.ones(len(key), bool)
        live = np.arange(len(key))
        step_rank = np.where(v.left == np.arange(len(v.left)), -1, v.rank).astype(np.int64)  # of one character: nothing to undo
        while len(live):
            x, y = a[live], b[live]
            pair = (x.astype(np.uint64) << np.uint64(32)) | y.astype(np.uint64)
            at = np.minimum(np.searchsorted(v.pair_keys, pair), len(v.pair_keys) - 1)
            joined = np.where(v.pair_keys[at] == pair, v.rank[v.pair_ids[at]].astype(np.int64), top + 1)
            bad = joined < limit[live]
            out[live[bad]] = False
            rx, ry = step_rank[x], step_rank[y]
            over = ~bad & (rx < 0) & (ry < 0)
            undo_left = rx > ry
            # Equal ranks merge from left to right: the left piece of a pair may win a tie, the right one not.
            limit[live] = np.where(undo_left, rx, ry + 1)
            a[live] = np.where(undo_left, v.right[x], x)
            b[live] = np.where(undo_left, y, v.left[y])
            live = live[~bad & ~over]
        return out

    def segment(self, codes: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Words filled up to one length (rows of code points) to pieces, one row after another, and their counts."""
        n, length = codes.shape
        longest = min(self.v.longest, length)
        piece = np.full((length + 1, n, longest), -1, np.int32)  # of each end, word and length
        inside = np.arange(1, length + 1) <= size[:, None]
        h, power = np.zeros((n, length), np.uint64), np.uint64(1)
        with np.errstate(over="ignore"):
            for k in range(longest):
                h[:, k:] += (codes[:, : length - k] + np.uint64(1)) * power
                power = power * _B
                rows, end = np.nonzero(inside[:, k:])
                piece[end + k + 1, rows, k] = self._find(mix(h[rows, end + k]))
        last = np.full((length + 1, n), -1, np.int64)
        came = np.zeros((length + 1, n), np.int64)
        for end in range(1, length + 1):
            rows, k = np.nonzero(piece[end] >= 0)
            if not len(rows):
                break
            at, new = end - 1 - k, piece[end, rows, k].astype(np.int64)
            before = last[at, rows]
            good = at == 0
            some = np.flatnonzero(before >= 0)
            good[some] = self.border_holds(before[some], new[some])
            # The score is 0 or 1 and one piece at most scores 1: its length is the maximum of length times score.
            np.maximum.at(came[end], rows[good], k[good] + 1)
            last[end, rows[good]] = new[good]
        ids = np.zeros((n, length), np.int32)
        count = np.zeros(n, np.int64)
        at, rows = size.copy(), np.arange(n)
        while len(rows):
            ids[rows, count[rows]] = last[at[rows], rows]
            count[rows] += 1
            at[rows] -= came[at[rows], rows]
            rows = rows[at[rows] > 0]
        mask = np.arange(length) < count[:, None]
        back = np.where(mask, count[:, None] - 1 - np.arange(length), 0)
        return np.take_along_axis(ids, back, 1)[mask], count

    def _batches(self, codes: np.ndarray, starts: np.ndarray, size: np.ndarray, width: int):
        """Pieces of spans of at most ``width`` characters, a bounded number at a time."""
        flat, count = [np.zeros(0, np.int32)], [np.zeros(0, np.int64)]
        step = max(1, BATCH_CHARS // width)
        for k in range(0, len(starts), step):
            at, n = starts[k : k + step], size[k : k + step]
            inside = np.arange(width) < n[:, None]
            rows = np.where(inside, codes[np.minimum(at[:, None] + np.arange(width), len(codes) - 1)], 0)
            ids, c = self.segment(rows.astype(np.uint64), n)
            flat.append(ids), count.append(c)
        return np.concatenate(flat), np.concatenate(count)

    def _words(self, codes: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> Pieces:
        """Pieces of each word, whatever its length."""
        size = ends - starts
        kind = np.searchsorted(LENGTHS, size)
        out = Pieces(len(starts))
        for c in np.unique(kind[kind < len(LENGTHS)]):
            group = np.flatnonzero(kind == c)
            out.add(group, *self._batches(codes, starts[group], size[group], int(LENGTHS[c])))
        wide, left = WINDOW, np.flatnonzero(kind == len(LENGTHS))
        while len(left):
            left, shift = self._windows(codes, starts, ends, left, wide, np.zeros(len(left), np.int64), out)
            if len(left):  # a repeated character has no border of its own: windows then begin where the first one cuts
                left, _ = self._windows(codes, starts, ends, left, wide, shift, out)
            wide *= WIDER
        return out

    def _windows(self, codes, starts, ends, words: np.ndarray, wide: int, shift: np.ndarray, out: Pieces) -> tuple[np.ndarray, np.ndarray]:
        """Long words by overlapping windows that advance together; the words left over are returned, with how far their first cut shifts the windows.

        Two windows join where both cut and the border between their pieces holds: then every border of
        the word holds, and only the library's segmentation has that property.
        """
        step = wide - 2 * wide // 5
        n = 1 + np.maximum(0, -((wide + shift - (ends - starts)[words]) // step)) * ((ends - starts)[words] > wide)
        n = np.where(((ends - starts)[words] > wide) & (n == 1), 2, n)
        word, place = np.repeat(words, n), np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        at = starts[word] + step * place + np.where(place > 0, np.repeat(shift, n), 0)
        size = np.minimum(wide, ends[word] - at)
        flat, count = self._batches(codes, at, size, int(size.max()))
        pieces = np.split(flat, np.cumsum(count)[:-1])
        failed, moved, k = [], [], 0
        for w, parts in zip(words.tolist(), n.tolist()):
            got, done = [], int(at[k])
            for i in range(k, k + parts):
                cut = at[i] + np.concatenate([[0], np.cumsum(self.length[pieces[i]])])
                first = 0
                if i > k:
                    both, x, y = np.intersect1d(before[1:], cut[:-1], assume_unique=True, return_indices=True)
                    holds = (both > done) & self.border_holds(pieces[i - 1][x].astype(np.int64), pieces[i][y].astype(np.int64))
                    if not holds.any():
                        break
                    seam = int(np.argmax(holds))
                    got.append(pieces[i - 1][np.searchsorted(before, done) : x[seam] + 1])
                    done, first = int(both[seam]), int(y[seam])
                before = cut
            else:
                whole = np.concatenate([*got, pieces[k + parts - 1][first:]])
                out.add(np.array([w]), whole, np.array([len(whole)]))
                k += parts
                continue
            first = at[k] + np.cumsum(self.length[pieces[k]])
            failed.append(w), moved.append(int(first[np.searchsorted(first, at[k] + step)] - at[k] - step))
            k += parts
        return np.array(failed, np.int64), np.array(moved, np.int64)

    def _learn(self, codes: np.ndarray, starts: np.ndarray, ends: np.ndarray, keys: np.ndarray):
        size = ends - starts
        spaced = (codes[starts] == SPACE) & (size > 1) & (codes[np.minimum(starts + 1, ends - 1)] == SPACE)
        lone = (size == 1) & ~self.known[codes[starts]]
        body = starts.copy()
        if spaced.any():  # runs of spaces: their pieces share one rank and merge by themselves
            solid = np.append(np.flatnonzero(codes != SPACE), len(codes))
            body[spaced] = np.minimum(solid[np.searchsorted(solid, starts[spaced])], ends[spaced])
        run = body - starts
        begin = np.where(spaced, body - 1, starts)  # the last mark of a run stands before its word
        whole = np.flatnonzero(~lone & (body < ends))
        out = Pieces(len(starts))
        words = self._words(codes, begin[whole], ends[whole])
        out.add(whole, *words.in_order())
        if lone.any():
            spelled = [self.v.byte_id[np.frombuffer(chr(c).encode(), np.uint8)] for c in codes[starts[lone]]]
            out.add(np.flatnonzero(lone), np.concatenate(spelled), np.array([len(x) for x in spelled]))
        for k in np.flatnonzero(spaced):
            tail = out.of(k)
            alone = not len(tail) or self.v.pieces[tail[0]] == chr(SPACE)
            ids = np.concatenate([self._spaces(int(run[k]) if alone else int(run[k]) - 1), tail[1:] if alone else tail])
            out.add(np.array([k]), ids, np.array([len(ids)]))
        flat, count = out.in_order()
        at = np.cumsum(count) - count + len(self.flat)
        self.flat = np.concatenate([self.flat, flat])
        key = np.concatenate([self.memory_key, keys])
        sort = np.argsort(key)
        self.memory_key = key[sort]
        self.memory_at = np.concatenate([self.memory_at, at])[sort]
        self.memory_n = np.concatenate([self.memory_n, count])[sort]

    def _spaces(self, run: int) -> np.ndarray:
        """Pieces of a run of word marks: neighbours merge from the left while a piece exists for them (one pass over a stack)."""
        parts: list[int] = []
        for _ in range(run):
            parts.append(1)
            while len(parts) > 1 and parts[-2] + parts[-1] in self.space_runs:
                parts[-2:] = [parts[-2] + parts[-1]]
        ids = {n: self.v._index[chr(SPACE) * n] for n in set(parts)}
        return np.array([ids[n] for n in parts], np.int32)

    def encode(self, column, at: int, end: int, raw: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of a slice's texts, one after another, and their offsets."""
        codes = np.frombuffer(raw.tobytes().decode("utf-8", "replace").encode("utf-32-le"), np.uint32).astype(np.int64)
        lead = np.zeros(len(raw) + 1, np.int64)
        np.cumsum((raw & 0xC0) != 0x80, out=lead[1:])
        first = lead[off]
        some = np.flatnonzero(np.diff(first) > 0)
        codes = np.insert(codes, first[some], 32)  # the word mark before a text
        first = first + np.concatenate([[0], np.cumsum(np.diff(first) > 0)])
        codes[codes == 32] = SPACE
        n = len(codes)
        ids, cuts = np.zeros(0, np.int32), np.zeros(end - at + 1, np.int64)
        if not n:
            return ids, cuts
        space, odd = codes == SPACE, ~self.known[codes]
        begin = odd.copy()
        begin[1:] |= odd[:-1] | (space[1:] & ~space[:-1])
        begin[first[:-1][some]] = True
        starts = np.flatnonzero(begin)
        ends = np.append(starts[1:], n)
        key = _word_keys(codes, starts, ends)
        unique, example, word = np.unique(key, return_index=True, return_inverse=True)
        if len(self.memory_key) + len(unique) > MEMORY_WORDS:
            self.forget()
        new = unique[~self._remembers(unique)]
        if len(new):
            pick = example[np.searchsorted(unique, new)]
            self._learn(codes, starts[pick], ends[pick], new)
        slot = np.searchsorted(self.memory_key, unique)
        where, count = self.memory_at[slot][word], self.memory_n[slot][word]
        total = np.concatenate([[0], np.cumsum(count)])
        ids = self.flat[np.repeat(where - total[:-1], count) + np.arange(total[-1])]
        return ids, total[np.searchsorted(starts, first)]

    def _remembers(self, key: np.ndarray) -> np.ndarray:
        if not len(self.memory_key):
            return np.zeros(len(key), bool)
        at = np.minimum(np.searchsorted(self.memory_key, key), len(self.memory_key) - 1)
        return self.memory_key[at] == key


def _word_keys(codes: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    inverse = np.uint64(pow(int(_B), -1, 1 << 64))
    n = len(codes)
    up, down = np.full(n, _B, np.uint64), np.full(n, inverse, np.uint64)
    up[0] = down[0] = 1
    total = np.zeros(n + 1, np.uint64)
    np.cumsum(mix(codes.astype(np.uint64) + np.uint64(1)) * np.multiply.accumulate(up), out=total[1:])
    size = (ends - starts).astype(np.uint64)
    return mix((total[ends] - total[starts]) * np.multiply.accumulate(down)[starts] + size * np.uint64(0xD6E8FEB86659FD93))


class Decoder:
    """Ids back to UTF-8 bytes, for many texts at once."""

    def __init__(self, vocab: Vocabulary):
        single = {int(k): bytes([b]) for b, k in enumerate(vocab.byte_id)}
        control = lambda k: vocab.rank[k] < 0
        parts = [
            single.get(k, b"" if control(k) else p.replace(chr(SPACE), " ").encode()) for k, p in enumerate(vocab.pieces)
        ]
        self.size = np.array([len(p) for p in parts])
        self.at = np.concatenate([[0], np.cumsum(self.size)[:-1]])
        self.flat = np.frombuffer(b"".join(parts), np.uint8)

    def decode(self, ids: np.ndarray, cuts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Bytes and offsets of the texts, without the mark before a text."""
        size = self.size[ids]
        total = np.concatenate([[0], np.cumsum(size)])
        raw = self.flat[np.repeat(self.at[ids] - total[:-1], size) + np.arange(total[-1])]
        off = total[cuts]
        led = np.flatnonzero((np.diff(off) > 0))
        led = led[raw[off[:-1][led]] == 32]
        keep = np.ones(len(raw), bool)
        keep[off[:-1][led]] = False
        gone = np.zeros(len(off), np.int64)
        gone[led + 1] = 1
        return raw[keep], off - np.cumsum(gone)


def encode_pieces(
    docs: DataFrame, vocab: Vocabulary, text_col: str = "text", ids_col: str = "piece_ids", exact_col: str | None = None
) -> DataFrame:
    """``docs`` plus the piece ids of every whole text; no shuffle.  ``exact_col`` adds whether they decode to the text.

    Null or empty text has no pieces.  Characters without a piece are spelled in byte pieces.  Repeated
    rows get equal ids; an empty table stays empty; a column named like the result is replaced.
    """
    names = [ids_col, exact_col] if exact_col else [ids_col]
    docs = docs.drop(*names)
    shared = docs.sparkSession.sparkContext.broadcast(vocab)
    fields = [StructField(ids_col, ArrayType(IntegerType())), StructField(exact_col or "", BooleanType())]
    schema = StructType([*docs.schema.fields, *fields[: len(names)]])

    def encoded(batches):
        work, reader = Segmenter(shared.value), Decoder(shared.value)
        for b in batches:
            column = b.column(text_col)
            for at, end, raw, off in slices(column):
                ids, cuts = work.encode(column, at, end, raw, off)
                lists = pa.ListArray.from_arrays(pa.array(cuts, pa.int32()), pa.array(ids, pa.int32()))
                part = b.slice(at, end - at)
                more = [lists]
                if exact_col:
                    back, cut = reader.decode(ids, cuts)
                    more.append(pa.array(_same_texts(raw, off, back, cut)))
                yield pa.RecordBatch.from_arrays([*part.columns, *more], [*part.schema.names, *names])

    return docs.mapInArrow(encoded, schema)


def _same_texts(raw: np.ndarray, off: np.ndarray, back: np.ndarray, cut: np.ndarray) -> np.ndarray:
    same = np.diff(off) == np.diff(cut)
    if same.all() and np.array_equal(raw, back):
        return same
    return same & np.array([np.array_equal(raw[a:b], back[c:d]) for a, b, c, d in zip(off[:-1], off[1:], cut[:-1], cut[1:])], bool)


def decode_pieces(docs: DataFrame, vocab: Vocabulary, ids_col: str = "piece_ids", text_col: str = "decoded") -> DataFrame:
    """``docs`` plus the text that piece ids stand for; null ids read as none, bytes that are no UTF-8 as U+FFFD.

    Exact for every text encoded here, but that the word mark U+2581 reads as a space.
    """
    docs = docs.drop(text_col)
    shared = docs.sparkSession.sparkContext.broadcast(vocab)
    schema = StructType([*docs.schema.fields, StructField(text_col, StringType())])

    def decoded(batches):
        work = Decoder(shared.value)
        for b in batches:
            for k in range(0, b.num_rows, 512):
                part = b.slice(k, 512)
                lists = part.column(ids_col)
                count = lists.value_lengths().fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
                ids = lists.flatten().to_numpy(zero_copy_only=False).astype(np.int64)
                raw, off = work.decode(ids, np.concatenate([[0], np.cumsum(count)]))
                whole = raw.tobytes()
                texts = pa.array([whole[i:j].decode("utf-8", "replace") for i, j in zip(off[:-1], off[1:])], pa.string())
                yield pa.RecordBatch.from_arrays([*part.columns, texts], [*part.schema.names, text_col])

    return docs.mapInArrow(decoded, schema)
