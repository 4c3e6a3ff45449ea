"""SentencePiece encoding and decoding for merge-type (BPE) vocabularies, with an agenda ordered by score.

Encoding keeps, for the symbols of a word, an agenda of adjacent pairs that are pieces; the pair of the best score
(leftmost of equals) is merged and its neighbours enter the agenda, until no pair is a piece.  Symbols outside the
vocabulary fall back to their bytes.

No piece has a word mark after another character (checked when a model is loaded), so no merge crosses the start of a
run of marks: a text's ids are its words' ids, one after the other.  Words are hashed and made distinct a slice of an
Arrow batch at a time, and the agendas of all distinct words of similar length are worked through together as the rows
of a matrix; words beyond ``WIDEST`` symbols use a heap.  ``CHECKED_ROWS`` rows of every batch are checked against the
sentencepiece library, and one that differs is an error; the other rows rest on the tests, which compare all.

Edge cases: a null text is empty and gets begin and end ids only; special strings in texts are ordinary text; very long
texts are encoded whole; repeated rows and null ids are kept; other columns, whatever their names, are ignored; an empty
table gives an empty result; memory is bounded by the slice (or the longest single text).
"""

from __future__ import annotations

import hashlib
import heapq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .textkernel import mix, powers, slices

MARK = 0x2581
WIDEST = 48
#: Rows of each batch that are encoded and decoded by the library too.
CHECKED_ROWS = 16
ODD = 0x9E3779B97F4A7C15
_loaded: dict[str, object] = {}


class Codec:
    def __init__(self, path: str):
        import sentencepiece

        self.library = sp = sentencepiece.SentencePieceProcessor(model_file=path)
        n = sp.vocab_size()
        pieces = [sp.id_to_piece(i) for i in range(n)]
        normal = [not (sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i) or sp.is_byte(i)) for i in range(n)]
        ids = {p: i for i, p in enumerate(pieces) if normal[i]}
        if any("▁" in p.lstrip("▁") for p in ids):
            raise ValueError("a piece holds a word mark inside; words can't be encoded one by one")
        self.n, self.bos, self.eos = n, sp.bos_id(), sp.eos_id()
        self.bytes = np.array([next((i for i in range(n) if sp.is_byte(i) and pieces[i] == f"<0x{b:02X}>"), -1) for b in range(256)], np.int32)
        self.symbol = np.full(0x110000, -1, np.int32)
        for p, i in ids.items():
            if len(p) == 1:
                self.symbol[ord(p)] = i
        pairs = sorted((ids[p[:k]] * n + ids[p[k:]], i) for p, i in ids.items() for k in range(1, len(p)) if p[:k] in ids and p[k:] in ids)
        self.pair_keys, self.pair_ids = np.array([k for k, _ in pairs], np.int64), np.array([i for _, i in pairs], np.int32)
        self.pair_of = dict(pairs)
        order = np.argsort([-sp.get_score(i) for i in range(n)], kind="stable")
        self.rank = np.empty(n, np.int32)  # by score, best first
        self.rank[order] = np.arange(n, dtype=np.int32)
        shown = [b"" if sp.is_control(i) else bytes([int(pieces[i][3:5], 16)]) if sp.is_byte(i) else " ⁇ ".encode() if sp.is_unknown(i) else pieces[i].replace("▁", " ").encode() for i in range(n)]
        self.shown = np.frombuffer(b"".join(shown), np.uint8)
        self.shown_len = np.array([len(x) for x in shown], np.int64)
        self.shown_at = np.cumsum(self.shown_len) - self.shown_len
        self.worst = np.iinfo(np.int32).max
        self.up, self.down = powers(ODD, 1), powers(pow(ODD, -1, 1 << 64), 1)

    def pair(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Id of the piece that the two symbols make, or -1."""
        key = left.astype(np.int64) * self.n + right
        at = np.minimum(np.searchsorted(self.pair_keys, key), len(self.pair_keys) - 1)
        return np.where((self.pair_keys[at] == key) & (left >= 0) & (right >= 0), self.pair_ids[at], -1)

    def agenda_rows(self, sym: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Works the agendas of all rows of ``sym`` (symbols, -2 from ``size`` on) at once; gives symbols and sizes."""
        done, done_size = sym.copy(), size.copy()
        rows = np.arange(len(sym))
        made = np.full(sym.shape, -1, np.int32)
        if sym.shape[1] > 1:
            made[:, :-1] = self.pair(sym[:, :-1], sym[:, 1:])
        best = np.where(made >= 0, self.rank[made], self.worst)
        cols = np.arange(sym.shape[1])
        while len(rows):
            at = best.argmin(axis=1)
            k = np.arange(len(rows))
            live = best[k, at] < self.worst
            if not live.all():
                out = rows[~live]
                done[out], done_size[out] = sym[~live], size[~live]
                rows, sym, size, made, best, at = rows[live], sym[live], size[live], made[live], best[live], at[live]
                k = k[: len(rows)]
                if not len(rows):
                    break
            sym[k, at] = made[k, at]
            source = np.minimum(cols[None, :] + (cols[None, :] > at[:, None]), len(cols) - 1)
            sym, made, best = (np.take_along_axis(x, source, axis=1) for x in (sym, made, best))
            size = size - 1
            sym[k, size] = -2
            made[k, size], best[k, size] = -1, self.worst
            made[k, size - 1], best[k, size - 1] = -1, self.worst
            for where, exists in ((at - 1, at > 0), (at, at < size - 1)):
                r, c = k[exists], where[exists]
                new = self.pair(sym[r, c], sym[r, c + 1])
                made[r, c] = new
                best[r, c] = np.where(new >= 0, self.rank[new], self.worst)
        return done, done_size

    def agenda_heap(self, sym: list[int]) -> list[int]:
        """The same for one long word: a heap of (rank, place) over a linked list of symbols."""
        after, before = list(range(1, len(sym))) + [-1], list(range(-1, len(sym) - 1))
        agenda: list[tuple[int, int, int, int]] = []

        def offer(i: int) -> None:
            if i >= 0 and (j := after[i]) >= 0 and sym[i] >= 0 and sym[j] >= 0 and (m := self.pair_of.get(sym[i] * self.n + sym[j])) is not None:
                heapq.heappush(agenda, (int(self.rank[m]), i, sym[i], sym[j]))

        for i in range(len(sym)):
            offer(i)
        while agenda:
            _, i, left, right = heapq.heappop(agenda)
            j = after[i]
            if sym[i] != left or j < 0 or sym[j] != right:
                continue
            sym[i], sym[j], after[i] = self.pair_of[left * self.n + right], -9, after[j]
            if after[j] >= 0:
                before[after[j]] = i
            offer(before[i])
            offer(i)
        out, i = [], 0
        while i >= 0:
            out.append(sym[i])
            i = after[i]
        return out

    def encode_words(self, chars: np.ndarray, starts: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of the words chars[start : start + length], one after the other, and how many each has."""
        symbol = self.symbol[chars]
        # Characters outside the vocabulary carry their code point below -2 until they fall back to bytes.
        symbol = np.where(symbol >= 0, symbol, -3 - chars.astype(np.int32))
        parts: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []  # words, their sizes, their symbols
        low = 0
        for width in (3, 5, 7, 9, 12, 16, 24, WIDEST):
            which = np.flatnonzero((lengths > low) & (lengths <= width))
            low = width
            if len(which):
                cols = np.arange(width)
                inside = cols[None, :] < lengths[which][:, None]
                sym = np.where(inside, symbol[np.minimum(starts[which][:, None] + cols, len(symbol) - 1)], -2)
                sym, size = self.agenda_rows(sym, lengths[which].copy())
                parts.append((which, size, sym[cols[None, :] < size[:, None]]))
        for w in np.flatnonzero(lengths > WIDEST):
            sym = self.agenda_heap(symbol[starts[w] : starts[w] + lengths[w]].tolist())
            parts.append((np.array([w]), np.array([len(sym)]), np.array(sym, np.int32)))
        size = np.zeros(len(starts), np.int64)
        for which, n, _ in parts:
            size[which] = n
        at = np.cumsum(size) - size
        flat = np.empty(int(size.sum()), np.int32)
        for which, n, sym in parts:
            flat[np.repeat(at[which] - (np.cumsum(n) - n), n) + np.arange(len(sym))] = sym
        unknown = np.flatnonzero(flat < 0)
        if not len(unknown):
            return flat, size
        # Byte fallback: each unknown symbol becomes the ids of its UTF-8 bytes.
        codes = -3 - flat[unknown]
        tails = [self.bytes[list(chr(c).encode("utf-8", "surrogatepass"))] for c in codes]
        grow = np.ones(len(flat), np.int64)
        grow[unknown] = [len(t) for t in tails]
        new_at = np.cumsum(grow) - grow
        out = np.empty(int(grow.sum()), np.int32)
        known = flat >= 0
        out[new_at[known]] = flat[known]
        out[np.concatenate([np.arange(a, a + len(t)) for a, t in zip(new_at[unknown], tails, strict=True)])] = np.concatenate(tails)
        ends = np.concatenate([new_at, [len(out)]])
        return out, ends[at + size] - ends[at]

    def word_bounds(self, chars: np.ndarray, text_starts: np.ndarray) -> np.ndarray:
        mark = chars == MARK
        start = np.zeros(len(chars), bool)
        start[1:] = mark[1:] & ~mark[:-1]
        start[text_starts] = True
        return np.flatnonzero(start)

    def encode(self, texts: list[str]) -> list[np.ndarray]:
        """Ids of every text, with begin and end ids."""
        filled = ["▁" + t if t else "" for t in texts]
        lengths = np.array([len(t) for t in filled], np.int64)
        chars = np.frombuffer("".join(filled).encode("utf-32-le", "surrogatepass"), np.uint32).copy()
        chars[chars == 32] = MARK
        bounds = np.concatenate([[0], np.cumsum(lengths)])
        if len(chars):
            first = self.word_bounds(chars, bounds[:-1][lengths > 0])
            size = np.diff(np.concatenate([first, [len(chars)]]))
            _, pick, which = np.unique(self.word_hashes(chars, first, size), return_index=True, return_inverse=True)
            ids, n = self.encode_words(chars, first[pick], size[pick])
            at = np.cumsum(n) - n
            word_n = n[which]
            word_end = np.cumsum(word_n)
            flat = ids[np.repeat(at[which] - (word_end - word_n), word_n) + np.arange(int(word_end[-1]))]
            ends = np.concatenate([[0], word_end])[np.searchsorted(first, bounds)]
        else:
            flat, ends = np.zeros(0, np.int32), np.zeros(len(texts) + 1, np.int64)
        return [np.concatenate([[self.bos], flat[a:b], [self.eos]]).astype("<u4") for a, b in zip(ends[:-1], ends[1:], strict=True)]

    def word_hashes(self, chars: np.ndarray, first: np.ndarray, size: np.ndarray) -> np.ndarray:
        if len(self.up) <= len(chars):
            self.up, self.down = powers(ODD, len(chars) + 1), powers(pow(ODD, -1, 1 << 64), len(chars) + 1)
        run = np.zeros(len(chars) + 1, np.uint64)
        np.cumsum(mix(chars.astype(np.uint64) + np.uint64(1)) * self.up[: len(chars)], out=run[1:])
        return mix((run[first + size] - run[first]) * self.down[first] + size.astype(np.uint64) * np.uint64(ODD))

    def decode(self, ids: np.ndarray) -> bytes:
        """Text of the ids in UTF-8: pieces joined, marks as spaces, without the space put before the first word."""
        n = self.shown_len[ids]
        end = np.cumsum(n)
        if not len(end) or not end[-1]:
            return b""
        raw = self.shown[np.repeat(self.shown_at[ids] - (end - n), n) + np.arange(int(end[-1]))].tobytes()
        return raw[1:] if raw[:1] == b" " else raw


def codec(path: str) -> Codec:
    if path not in _loaded:
        _loaded[path] = Codec(path)
    return _loaded[path]


def checked(c: Codec, texts: list[str], ids: list[np.ndarray], shown: list[bytes], rows: int) -> None:
    for i in range(0, len(texts), max(1, len(texts) // max(1, rows))):
        want = c.library.encode(texts[i], add_bos=True, add_eos=True)
        if want != ids[i].tolist() or c.library.decode(want).encode("utf-8", "surrogatepass") != shown[i]:
            raise ValueError(f"encoding differs from the library's on {texts[i][:80]!r}")


def encoded(docs: DataFrame, model: str, keep: list[str], text: str = "text", outputs: tuple = ("ids", "decoded"), checked_rows: int = CHECKED_ROWS) -> DataFrame:
    """Columns ``keep``, n_tokens, ids (array of int) and decoded text if among ``outputs``, and the SHA-256 of both."""
    kept = docs.select(*keep, text).schema
    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in kept if f.name in keep)

    types = "ids array<int>, " * ("ids" in outputs) + "decoded string, " * ("decoded" in outputs)

    def run(batches):
        c = codec(model)
        for batch in batches:
            left = checked_rows
            for part in slices(batch, text, 1 << 20):
                texts = ["" if t is None else t for t in part.column(text).to_pylist()]
                ids = c.encode(texts)
                shown = [c.decode(x) for x in ids]
                rows = -(-left * part.num_rows // batch.num_rows)
                checked(c, texts, ids, shown, rows)
                at = np.cumsum([0, *map(len, ids)]).astype(np.int32)
                made = {k: part.column(k) for k in keep} | {"n_tokens": pa.array([len(x) for x in ids], pa.int64())}
                if "ids" in outputs:
                    made["ids"] = pa.ListArray.from_arrays(pa.array(at), pa.array(np.concatenate(ids).astype(np.int32)))
                if "decoded" in outputs:
                    made["decoded"] = pa.array([x.decode("utf-8", "replace") for x in shown], pa.string())
                made["ids_sha256"] = pa.array([hashlib.sha256(x.tobytes()).hexdigest() for x in ids])
                made["decoded_sha256"] = pa.array([hashlib.sha256(x).hexdigest() for x in shown])
                yield pa.RecordBatch.from_pydict(made)

    return docs.select(*dict.fromkeys([*keep, text])).mapInArrow(run, f"{fields}, n_tokens long, {types}ids_sha256 string, decoded_sha256 string")


def op6_piece_codec(docs: DataFrame) -> DataFrame:
    from earlyfold import _tokenizer_assets

    model = str(_tokenizer_assets.path("piece_bpe_32k.model"))
    return encoded(docs, model, ["doc_id"], outputs=()).select("doc_id", "n_tokens", "ids_sha256", "decoded_sha256")
