"""SentencePiece encoding and decoding with a batched numpy Viterbi search.

A text becomes, as in the model's format, a leading mark and marks for spaces;
it is cut where no piece can reach across (before a run of marks, and around
line feeds).  Distinct words of equal length advance together: hashes of all
their substrings that end at one position are looked up among the sorted hashes
of the pieces, and the best predecessor is a maximum over the lengths.  The best
segmentation has the greatest sum of scores; of equal sums the one with the
longer last piece is taken.  Characters outside all pieces become byte pieces.
A long word is first cut where no piece of its substrings reaches across, which
changes nothing, so that text without spaces is batched too.  A literal mark
character in a text is encoded as bytes, so decoding is exact for every text.
"""

from __future__ import annotations

import hashlib
import re
from pathlib import Path

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from patternmine.llm.flat import mix, pieces

#: where the public tokenizers' files are on this machine; a parameter everywhere
MODEL_PATH = "/opt/tokenizers/piece_bpe_32k.model"
MARK = "▁"
#: words longer than this are cut where no piece reaches across before the search
LONG = 96
#: words that advance together, and their characters (a longer word is alone): their arrays stay in the cache
GROUP_WORDS = 8_192
GROUP_CHARACTERS = 800_000
#: distinct words remembered by a worker
CACHE_WORDS = 200_000
_BASE = np.uint64(0x9E3779B97F4A7C15)
_UNKNOWN_PENALTY = 10.0


def _codes(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)


def _values(codes: np.ndarray) -> np.ndarray:
    """One hash value per character; none is zero, so that a leading character always counts."""
    return mix(codes.astype(np.uint64) + np.uint64(1))


class PieceModel:
    """Pieces, scores and the byte pieces of a model file."""

    def __init__(self, pieces_: list[str], scores: list[float], kinds: list[str]):
        """kinds: "piece", "byte", "control" or "unknown", by id."""
        self.pieces, self.kinds = pieces_, kinds
        self.scores = np.array(scores, np.float64)
        self.byte_ids = np.full(256, -1, np.int64)
        for i, (p, k) in enumerate(zip(pieces_, kinds, strict=True)):
            if k == "byte":
                self.byte_ids[int(p[3:5], 16)] = i
        if (self.byte_ids < 0).any():
            raise ValueError("the model has no byte pieces; unknown characters could not be decoded")
        self.normal = {p: i for i, (p, k) in enumerate(zip(pieces_, kinds, strict=True)) if k == "piece"}
        # the mark as such is only reached through spaces; a literal mark goes by bytes
        self.most = max(map(len, self.normal))
        self.floor = min(self.scores[i] for i in self.normal.values()) - _UNKNOWN_PENALTY
        if any(not re.fullmatch(f"{MARK}*[^{MARK}]*", p) for p in self.normal):
            raise ValueError("a piece has marks inside; words could not be cut at marks")
        self.cuts_lines = not any("\n" in p for p in self.normal)
        units = f"{MARK}*[^{MARK}\n]+|{MARK}+|\n" if self.cuts_lines else f"{MARK}*[^{MARK}]+|{MARK}+"
        self.units = re.compile(units)
        ids = np.array(list(self.normal.values()), np.int64)
        keys = np.array([self._hash_one(p) for p in self.normal], np.uint64)
        order = np.argsort(keys)
        self.keys, self.key_ids = keys[order], ids[order]
        if len(np.unique(self.keys)) != len(self.keys):
            raise ValueError("two pieces have one hash")
        texts = [bytes([int(p[3:5], 16)]) if k == "byte" else p.replace(MARK, " ").encode() if k == "piece" else b"" for p, k in zip(pieces_, kinds, strict=True)]
        self.lengths = np.array([len(t) for t in texts], np.int64)
        self.begins = np.cumsum(self.lengths) - self.lengths
        self.bytes = np.frombuffer(b"".join(texts), np.uint8)

    @classmethod
    def load(cls, path: str = MODEL_PATH) -> PieceModel:
        import sentencepiece

        if not Path(path).is_file():
            raise FileNotFoundError(f"no tokenizer model at {path}; pass model_path")
        m = sentencepiece.SentencePieceProcessor(model_file=path)
        ids = range(m.get_piece_size())
        kind = lambda i: "byte" if m.is_byte(i) else "control" if m.is_control(i) else "unknown" if m.is_unknown(i) else "piece"
        return cls([m.id_to_piece(i) for i in ids], [m.get_score(i) for i in ids], [kind(i) for i in ids])

    def _hash_one(self, piece: str) -> int:
        h = 0
        for v in _values(_codes(piece)).tolist():
            h = (h * int(_BASE) + v) & 0xFFFFFFFFFFFFFFFF
        return h

    # -- search ------------------------------------------------------------

    def _group(self, words: list[str]) -> np.ndarray:
        """Best pieces of words of one length, all at once, one row each, filled from the right;
        -1 - codepoint stands for an unknown character."""
        n, size = len(words), len(words[0])
        codes = _codes("".join(words)).reshape(n, size)
        values = _values(codes)
        prefix = np.zeros((n, size + 1), np.uint64)
        for j in range(size):
            prefix[:, j + 1] = prefix[:, j] * _BASE + values[:, j]
        powers = np.concatenate([np.ones(1, np.uint64), np.cumprod(np.full(self.most, _BASE, np.uint64))])
        best = np.zeros((n, size + 1))
        came = np.zeros((n, size + 1), np.int64)
        chosen = np.zeros((n, size + 1), np.int64)
        rows = np.arange(n)
        for j in range(1, size + 1):
            spans = np.arange(min(j, self.most), 0, -1)  # longest first: it wins ties
            sub = prefix[:, [j]] - prefix[:, j - spans] * powers[spans]
            at = np.searchsorted(self.keys, sub)
            at[at == len(self.keys)] = 0
            hit = self.keys[at] == sub
            ids = np.where(hit, self.key_ids[at], -1)
            score = best[:, j - spans] + np.where(hit, self.scores[ids], -np.inf)
            alone = ~hit[:, -1]
            score[alone, -1] = best[alone, j - 1] + self.floor
            pick = score.argmax(axis=1)
            best[:, j], came[:, j], chosen[:, j] = score[rows, pick], spans[pick], ids[rows, pick]
        found = np.full((n, size), _NO_PIECE, np.int64)
        left, at = np.full(n, size), size - 1
        while True:
            active = np.flatnonzero(left)
            if not len(active):
                break
            j = left[active]
            p = chosen[active, j]
            found[active, at] = np.where(p >= 0, p, -1 - codes[active, j - 1].astype(np.int64))
            left[active] = j - came[active, j]
            at -= 1
        return found

    def _cuts(self, word: str) -> list[str]:
        """``word`` in parts between which no piece reaches."""
        size = len(word)
        values = _values(_codes(word))
        over = np.zeros(size + 1, np.int64)  # pieces that begin before a position and end after it
        sub = values.copy()
        for span in range(2, min(self.most, size) + 1):
            sub = sub[:-1] * _BASE + values[span - 1 :]
            at = np.searchsorted(self.keys, sub)
            at[at == len(self.keys)] = 0
            begin = np.flatnonzero(self.keys[at] == sub)
            over += np.bincount(begin + 1, minlength=size + 1) - np.bincount(begin + span, minlength=size + 1)
        free = np.flatnonzero(np.cumsum(over)[1:-1] == 0) + 1
        ends = [0, *free.tolist(), size]
        return [word[a:b] for a, b in zip(ends, ends[1:], strict=False)]

    def segment_flat(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(piece ids of all words end to end, number of ids of each word); ``MARK`` means a space."""
        cut = {i: self._cuts(w) for i, w in enumerate(words) if len(w) > LONG}
        if not cut:
            return self._searched(words)
        # the distinct parts of all words are searched, then put together again
        units = [cut.get(i, [w]) for i, w in enumerate(words)]
        place: dict[str, int] = {}
        code = np.array([place.setdefault(u, len(place)) for us in units for u in us], np.int64)
        ids, counts = self._searched(list(place))
        n = counts[code]
        ends = np.cumsum(n)
        begins = np.cumsum(counts) - counts
        flat = ids[np.arange(int(ends[-1])) + np.repeat(begins[code] - (ends - n), n)]
        borders = np.concatenate([np.zeros(1, np.int64), np.cumsum([len(us) for us in units])])
        return flat, np.diff(np.concatenate([np.zeros(1, np.int64), ends])[borders])

    def _searched(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        parts: list[np.ndarray] = []
        order: list[int] = []
        counts = np.zeros(len(words), np.int64)
        by_length: dict[int, list[int]] = {}
        for i, w in enumerate(words):
            by_length.setdefault(len(w), []).append(i)
        for size, members in by_length.items():
            step = max(1, min(GROUP_WORDS, GROUP_CHARACTERS // max(1, size)))
            for a in range(0, len(members) if size else 0, step):
                part = np.array(members[a : a + step])
                grid = self._group([words[i] for i in part])
                used = grid != _NO_PIECE
                odd = (used & (grid < 0)).any(axis=1)
                counts[part[~odd]] = used[~odd].sum(axis=1)
                parts.append(grid[~odd][used[~odd]])
                order += part[~odd].tolist()
                for i, row, mask in zip(part[odd].tolist(), grid[odd], used[odd], strict=True):
                    found = np.array(self._with_bytes(row[mask].tolist()), np.int64)
                    parts.append(found)
                    counts[i] = len(found)
                    order.append(i)
        if not parts:
            return np.zeros(0, np.int64), counts
        ids = np.concatenate(parts)
        begins = np.zeros(len(words), np.int64)
        n = counts[order]
        begins[order] = np.cumsum(n) - n
        ends = np.cumsum(counts)
        return ids[np.arange(int(ends[-1])) + np.repeat(begins - (ends - counts), counts)], counts

    def segment(self, words: list[str]) -> list[list[int]]:
        ids, counts = self.segment_flat(words)
        return [x.tolist() for x in np.split(ids, np.cumsum(counts)[:-1])] if words else []

    def _with_bytes(self, found: list[int]) -> list[int]:
        out: list[int] = []
        for p in found:
            if p >= 0:
                out.append(p)
            else:
                c = chr(-1 - p)
                out += self.byte_ids[list((MARK if c == _LITERAL else c).encode())].tolist()
        return out

    def score(self, ids: list[int]) -> float:
        """Sum of scores of the segmentation, an unknown character counting once."""
        total, left = 0.0, 0
        for i in ids:
            if self.kinds[i] != "byte":
                total += self.scores[i]
            elif left:
                left -= 1
            else:
                b = int(self.pieces[i][3:5], 16)
                left = 0 if b < 0x80 else 1 if b < 0xE0 else 2 if b < 0xF0 else 3
                total += self.floor
        return total

    # -- texts -------------------------------------------------------------

    def words(self, text: str) -> list[str]:
        if not text:
            return []
        if MARK in text:
            text = text.replace(MARK, _LITERAL)
        return self.units.findall(MARK + text.replace(" ", MARK))

    def encode(self, texts: list[str]) -> list[list[int]]:
        each = [self.words(t) for t in texts]
        distinct = list(dict.fromkeys(w for ws in each for w in ws))
        found = dict(zip(distinct, self.segment(distinct), strict=True))
        return [[i for w in ws for i in found[w]] for ws in each]

    def decode(self, ids) -> str:
        raw = self.decode_bytes(np.asarray(ids, np.int64)).tobytes()
        return raw[1:].decode() if raw[:1] == b" " else raw.decode()

    def decode_bytes(self, ids: np.ndarray) -> np.ndarray:
        """Bytes of all pieces end to end, the leading space included."""
        n = self.lengths[ids]
        if not n.sum():
            return np.zeros(0, np.uint8)
        ends = np.cumsum(n)
        return self.bytes[np.arange(int(ends[-1])) + np.repeat(self.begins[ids] - (ends - n), n)]


#: stands for a literal mark inside the search; half a surrogate pair, which no text can hold
_LITERAL = "\udc00"
_NO_PIECE = -(1 << 40)


class Encoder:
    """Encodes row after row with a memory of words already searched (bounded)."""

    def __init__(self, model: PieceModel):
        self.model = model
        self.reset()

    def reset(self):
        self.known: dict[str, int] = {}
        self.flat = np.zeros(0, np.int32)
        self.begins = np.zeros(0, np.int64)
        self.counts = np.zeros(0, np.int64)

    def batch(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts end to end, number of ids of each text)."""
        if len(self.known) > CACHE_WORDS:
            self.reset()
        known = self.known
        old = len(known)
        codes: list[int] = []
        lengths = []
        for t in texts:
            ws = self.model.words(t or "")
            codes += [known.setdefault(w, len(known)) for w in ws]
            lengths.append(len(ws))
        if len(known) > old:
            fresh = list(known)[old:]
            found, counts = self.model.segment_flat(fresh)
            self.begins = np.concatenate([self.begins, len(self.flat) + np.cumsum(counts) - counts])
            self.flat = np.concatenate([self.flat, found.astype(np.int32)])
            self.counts = np.concatenate([self.counts, counts])
        c = np.array(codes, np.int64)
        n = self.counts[c]
        ends = np.cumsum(n)
        ids = self.flat[np.arange(int(ends[-1]) if len(ends) else 0) + np.repeat(self.begins[c] - (ends - n), n)]
        word_ends = np.concatenate([np.zeros(1, np.int64), ends])
        borders = np.concatenate([np.zeros(1, np.int64), np.cumsum(lengths)])
        return ids, np.diff(word_ends[borders])


ENCODED = "doc_id long, n_tokens long, token_ids array<int>, decoded_sha256 string"


def encode_documents(docs: DataFrame, model_path: str = MODEL_PATH) -> DataFrame:
    """(doc_id, n_tokens, token_ids, decoded_sha256): ids of each text, and the hash of the
    text decoded from these ids (UTF-8).

    Null and empty texts have no tokens.  Rows are independent, so repeated
    rows, ties, empty tables and extra columns need no rule.
    """
    model = PieceModel.load(model_path)

    def run(batches):
        encoder = Encoder(model)
        for batch in batches:
            for part in pieces(batch, "text", 1_500_000):
                ids, counts = encoder.batch(part.column(1).to_pylist())
                offsets = np.concatenate([np.zeros(1, np.int64), np.cumsum(counts)])
                raw = model.decode_bytes(ids)
                ends = np.concatenate([np.zeros(1, np.int64), np.cumsum(model.lengths[ids])])[offsets]
                hashes = [hashlib.sha256(raw[min(a + 1, b) : b].tobytes()).hexdigest() for a, b in zip(ends, ends[1:], strict=False)]
                lists = pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(ids, pa.int32()))
                yield pa.RecordBatch.from_arrays([part.column(0).cast(pa.int64()), pa.array(counts, pa.int64()), lists, pa.array(hashes)], names=["doc_id", "n_tokens", "token_ids", "decoded_sha256"])

    return docs.select("doc_id", "text").mapInArrow(run, ENCODED)


def decode_documents(tokens: DataFrame, model_path: str = MODEL_PATH) -> DataFrame:
    """(doc_id, text) from (doc_id, token_ids)."""
    model = PieceModel.load(model_path)

    def run(batches):
        for batch in batches:
            texts = [model.decode(x or []) for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(texts, pa.string())], names=["doc_id", "text"])

    return tokens.select("doc_id", "token_ids").mapInArrow(run, "doc_id long, text string")
