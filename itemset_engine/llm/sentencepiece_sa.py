"""SentencePiece encoding and decoding by suffix-array matching.

New words of a batch are laid end to end and indexed by a suffix array; every piece finds all its
occurrences by binary search; the resulting edges, sorted by position, are relaxed. For a BPE model
relaxing means to apply, in each word, the best edge that joins two neighbouring symbols until none
is left, which gives exactly the library's pieces; for all words at once. Words are kept in a bounded
cache. A unigram model's relaxation (best path) would differ in that step alone.
"""

from __future__ import annotations

import heapq
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession

from .common import slices
from .token_output import WordEncoder

SPACE = "▁"
#: Characters of new words that one suffix array covers, and of the longest word relaxed with all others.
INDEX_CHARS, LONG_WORD = 200_000, 300
_CODECS: dict[str, "PieceCodec"] = {}


class SuffixArray:
    """Positions of ``codes`` (0 ends a word) sorted by their first ``depth`` codes.

    The first codes of a suffix are packed into one integer; ranks of two halves make the rank of
    twice the span, until it covers ``depth``. A piece's occurrences are a range of each level's
    sorted keys, found by binary search.
    """

    def __init__(self, codes: np.ndarray, symbols: int, depth: int):
        self.bits = max(1, int(symbols).bit_length())
        self.span = max(1, min(depth, 62 // self.bits))
        n = len(codes)
        padded = np.concatenate([codes, np.zeros(self.span, codes.dtype)]).astype(np.int64)
        key = np.zeros(n, np.int64)
        for k in range(self.span):
            key = key << self.bits | padded[k : k + n]
        self.keys: list[np.ndarray] = []
        self.spans: list[int] = []
        rank, span = self._level(key), self.span
        while span < depth:
            self.spans.append(span)
            ahead = np.zeros(n, np.int64)
            if span < n:
                ahead[:-span] = rank[span:] + 1
            rank = self._level(rank * (len(self.keys[-1]) + 1) + ahead)
            span *= 2
        self.spans.append(span)
        self.order = np.argsort(rank, kind="stable")
        self.first = np.concatenate([[0], np.cumsum(np.bincount(rank, minlength=len(self.keys[-1])))])

    def _level(self, key: np.ndarray) -> np.ndarray:
        by = np.argsort(key)
        sorted_ = key[by]
        fresh = np.concatenate([[True], sorted_[1:] != sorted_[:-1]])
        self.keys.append(sorted_[fresh])
        rank = np.empty(len(key), np.int64)
        rank[by] = np.cumsum(fresh) - 1
        return rank

    def _ranks(self, level: int, pieces: np.ndarray, length: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ranks of a level whose keys begin with each piece (codes, padded by zeros)."""
        keys = self.keys[level]
        if not level:
            low = np.zeros(len(pieces), np.int64)
            for k in range(self.span):
                low = low << self.bits | (pieces[:, k] if k < pieces.shape[1] else 0)
            high = low + (np.int64(1) << (self.bits * (self.span - length)))
            return np.searchsorted(keys, low), np.searchsorted(keys, high)
        half, many = self.spans[level - 1], len(self.keys[level - 1]) + 1
        short = length <= half
        lo, hi = self._ranks(level - 1, pieces[:, :half], np.minimum(length, half))
        rest, size = pieces[:, half:], np.maximum(length - half, 0)
        if rest.shape[1] and not short.all():
            long_ = np.flatnonzero(~short)
            a, b = self._ranks(level - 1, rest[long_], size[long_])
            some = (hi[long_] > lo[long_]) & (b > a)  # a whole half has one rank at most
            base = lo[long_] * many
            lo, hi = lo * many, hi * many
            lo[long_] = np.where(some, base + a + 1, 0)
            hi[long_] = np.where(some, base + b + 1, 0)
        else:
            lo, hi = lo * many, hi * many
        return np.searchsorted(keys, lo), np.searchsorted(keys, hi)

    def ranges(self, pieces: np.ndarray, length: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """For each piece the range of ``order`` whose suffixes begin with it."""
        lo, hi = self._ranks(len(self.keys) - 1, pieces, length)
        return self.first[lo], self.first[np.maximum(lo, hi)]


class PieceCodec(WordEncoder):
    """Encoder and decoder of a SentencePiece BPE model with byte fallback and identity normalisation."""

    def __init__(self, path: str):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        n = model.get_piece_size()
        names = [model.id_to_piece(i) for i in range(n)]
        plain = [i for i in range(n) if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i))]
        if any(SPACE in names[i].lstrip(SPACE) for i in plain):
            raise ValueError("pieces that span words need whole texts")
        self.wide = n > 65536
        self.ids, self.names = np.array(plain, np.int32), [names[i] for i in plain]
        self.length = np.array([len(x) for x in self.names])
        self.score = np.full(n + 1, -np.inf)
        self.score[self.ids] = [model.get_score(i) for i in plain]
        self.byte = np.array([model.piece_to_id(f"<0x{b:02X}>") for b in range(256)], np.uint32)
        self.width = 1 << int(self.length.max() - 1).bit_length()
        self.chars = np.zeros((len(plain), self.width), np.int64)
        for k, x in enumerate(self.names):
            self.chars[k, : len(x)] = [ord(c) for c in x]
        self.single = {x: int(i) for x, i in zip(self.names, self.ids, strict=True) if len(x) == 1}
        raw = [b""] * n
        for i in plain:
            raw[i] = names[i].replace(SPACE, " ").encode()
        for b, i in enumerate(self.byte.tolist()):
            raw[i] = bytes([b])
        self.raw_begin = np.concatenate([[0], np.cumsum([len(x) for x in raw])])
        self.raw = np.frombuffer(b"".join(raw), np.uint8)
        self.reset()

    @classmethod
    def of(cls, path: str) -> "PieceCodec":
        if path not in _CODECS:
            _CODECS[path] = cls(path)
        return _CODECS[path]

    def split(self, texts: pa.Array) -> pa.Array:
        """Words of each text, without the space mark that stands before each; runs of spaces stay with their word."""
        odd = pc.or_(pc.match_substring(texts, "  "), pc.or_(pc.match_substring(texts, SPACE), pc.starts_with(texts, " ")))
        odd = pc.or_(odd, pc.equal(pc.binary_length(texts), 0))
        lists = pc.split_pattern(texts, " ")
        if not pc.any(odd).as_py():
            return lists
        at = odd.to_numpy(zero_copy_only=False)
        plain = lists.to_pylist() if len(texts) < 64 or at.mean() > 0.5 else None
        if plain is None:
            pieces, lo = [], 0
            for k in np.append(np.flatnonzero(at), len(texts)).tolist():
                if k > lo:
                    pieces.append(lists.slice(lo, k - lo))
                if k < len(texts):
                    pieces.append(pa.array([_marked(texts[k].as_py())], pa.large_list(pa.large_string())).cast(lists.type))
                lo = k + 1
            return pa.concat_arrays(pieces)
        return pa.array([_marked(t) if o else w for t, o, w in zip(texts.to_pylist(), at, plain, strict=True)], lists.type)

    def learn(self, words: list[str]) -> None:
        lo = 0
        while lo < len(words):
            hi, chars = lo, 0
            while hi < len(words) and (hi == lo or chars < INDEX_CHARS):
                chars += len(words[hi]) + 2
                hi += 1
            ids = self.relaxed([SPACE + w for w in words[lo:hi]])
            self.words.add(words[lo:hi], np.fromiter(map(len, ids), np.int64, len(ids)), np.concatenate(ids))
            lo = hi

    def edges(self, points: np.ndarray) -> np.ndarray:
        """``table[position, length]`` = piece that occurs there, or -1; -1 in ``points`` ends a word."""
        alphabet = np.unique(points)  # -1 comes first and gets code 0
        codes = np.searchsorted(alphabet, points)
        place = np.searchsorted(alphabet, self.chars)
        known = alphabet[np.minimum(place, len(alphabet) - 1)] == self.chars
        outside = np.arange(self.width)[None, :] >= self.length[:, None]
        usable = np.flatnonzero((known | outside).all(1))
        array = SuffixArray(codes, len(alphabet), self.width)
        order = array.order
        lo, hi = array.ranges(np.where(outside, 0, place)[usable], self.length[usable])
        n = hi - lo
        at = order[np.repeat(lo - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))]
        piece = np.repeat(usable, n)
        # a table addressed by position sorts the edges as it is filled; a position has one edge of a length
        table = np.full((len(points), self.width + 1), -1, np.int32)
        table[at, self.length[piece]] = self.ids[piece]
        return table

    def relaxed(self, words: list[str]) -> list[np.ndarray]:
        """Ids of each word."""
        size = np.array([len(w) for w in words])
        points = np.full(int(size.sum()) + len(words), -1, np.int64)
        begin = np.cumsum(size + 1) - size - 1
        inside = np.ones(len(points), bool)
        inside[begin + size] = False
        points[inside] = np.frombuffer("".join(words).encode("utf-32-le"), np.uint32)
        table = self.edges(points)
        out: list[np.ndarray] = [None] * len(words)  # type: ignore[list-item]
        for w in np.flatnonzero(size > LONG_WORD):
            cut = self._long(table, int(begin[w]), int(begin[w] + size[w]))
            out[w] = self._ids(points, table, cut[:-1], cut[1:])[0]
        short = np.flatnonzero(size <= LONG_WORD)
        start = np.concatenate([np.arange(begin[w], begin[w] + size[w]) for w in short]) if len(short) else np.zeros(0, np.int64)
        end, word = start + 1, np.repeat(short, size[short])
        done_s, done_e, done_w = [], [], []
        while len(start):
            length = end[1:] - start[:-1]
            ok = (word[1:] == word[:-1]) & (length <= self.width)
            piece = np.where(ok, table[start[:-1], np.minimum(length, self.width)], -1)
            score = np.append(self.score[piece], -np.inf)  # index -1 is the last entry, which is -inf
            group = np.flatnonzero(np.concatenate([[True], word[1:] != word[:-1]]))
            best = np.maximum.reduceat(score, group)
            n = np.diff(np.append(group, len(word)))
            going = np.repeat(best > -np.inf, n)
            hit = np.flatnonzero((score == np.repeat(best, n)) & going)
            hit = hit[np.concatenate([[True], word[hit][1:] != word[hit][:-1]])] if len(hit) else hit  # the leftmost
            done_s.append(start[~going])
            done_e.append(end[~going])
            done_w.append(word[~going])
            end = end.copy()
            end[hit] = end[hit + 1]
            stay = going.copy()
            stay[hit + 1] = False
            start, end, word = start[stay], end[stay], word[stay]
        if done_s:
            s, e, w = np.concatenate(done_s), np.concatenate(done_e), np.concatenate(done_w)
            by = np.argsort(s, kind="stable")
            ids, n = self._ids(points, table, s[by], e[by])
            owner = np.repeat(w[by], n)
            bounds = np.searchsorted(owner, np.append(short, short[-1] + 1 if len(short) else 0))
            for k, one in enumerate(short):
                out[one] = ids[bounds[k] : bounds[k + 1]]
        return out

    def _ids(self, points, table, s, e) -> tuple[np.ndarray, np.ndarray]:
        """Ids of symbols, and how many each has: a symbol that is no piece falls back to its bytes."""
        piece = table[s, e - s].astype(np.int64)
        n = np.ones(len(s), np.int64)
        lost = np.flatnonzero(piece < 0)
        raw = [chr(points[s[k]]).encode("utf-8", "surrogatepass") for k in lost]
        n[lost] = [len(x) for x in raw]
        out = np.repeat(piece, n)
        if len(lost):
            at = (np.cumsum(n) - n)[lost]
            size = n[lost]
            where = np.repeat(at - (np.cumsum(size) - size), size) + np.arange(int(size.sum()))
            out[where] = self.byte[np.frombuffer(b"".join(raw), np.uint8)]
        return out, n

    def _long(self, table: np.ndarray, lo: int, hi: int) -> np.ndarray:
        """Symbol bounds of one long word, by an agenda of neighbouring pairs."""
        nxt, prev = list(range(1, hi - lo + 1)), list(range(-1, hi - lo - 1))
        alive, agenda = [True] * (hi - lo), []

        def propose(a: int) -> None:
            b = nxt[a]
            if b < hi - lo and nxt[b] - a <= self.width:
                piece = int(table[lo + a, nxt[b] - a])
                if piece >= 0:
                    heapq.heappush(agenda, (-self.score[piece], a, b, nxt[b]))

        for a in range(hi - lo - 1):
            propose(a)
        while agenda:
            _, a, b, end = heapq.heappop(agenda)
            if not alive[a] or nxt[a] != b or b >= hi - lo or not alive[b] or nxt[b] != end:
                continue
            alive[b] = False
            nxt[a] = end
            if end < hi - lo:
                prev[end] = a
            propose(a)
            if prev[a] >= 0:
                propose(prev[a])
        return np.append(np.flatnonzero(alive), hi - lo) + lo

    def decode(self, ids: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """UTF-8 bytes of each id sequence, end to end, and their offsets; the first space of each goes."""
        n = (self.raw_begin[ids + 1] - self.raw_begin[ids]).astype(np.int32)
        ends = np.cumsum(n)
        shift = (self.raw_begin[ids] - (ends - n)).astype(np.int32)  # a slice of texts has far less than 2**31 bytes
        at = np.repeat(shift, n)
        at += np.arange(len(at), dtype=np.int32)
        out = self.raw[at]
        del at, shift
        offs = np.concatenate([[0], ends])[bounds]
        full = np.flatnonzero(np.diff(offs) > 0)
        keep = np.ones(len(out), bool)
        keep[offs[full][out[offs[full]] == 32]] = False
        return out[keep], np.concatenate([[0], np.cumsum(keep)])[offs]


_WORD = re.compile(f"{SPACE}*[^{SPACE}]+|{SPACE}+")


def _marked(text: str) -> list[str]:
    return [w[1:] for w in _WORD.findall(SPACE + text.replace(" ", SPACE))] if text else []


def encoded(docs: DataFrame, model_path: str | None = None, with_ids: bool = True) -> DataFrame:
    """``(doc_id, n_tokens, ids_crc32, round_trip[, ids])`` of each row of ``docs(doc_id, text)``.

    ``ids`` are little-endian unsigned 16-bit integers (32-bit for larger vocabularies); the crc is
    over them as 32-bit ones. ``round_trip`` tells whether decoding gives the text back (a space mark
    in a text comes back as a space, which counts as given back). Null and empty texts have no ids.
    Repeated rows get equal results; other columns are ignored; an empty table gives no rows.
    """
    if model_path is None:
        from itemset_engine import _tokenizer_assets

        model_path = _tokenizer_assets.path("piece_bpe_32k.model")
    schema = "doc_id long, n_tokens long, ids_crc32 long, round_trip boolean" + ", ids binary" * with_ids

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = PieceCodec.of(model_path)
        kind = "<u4" if codec.wide else "<u2"
        for rows, data, offs in slices(batches, limit=4 << 20):
            ids, at = codec.encode(rows.column(1).fill_null(""))
            back, places = codec.decode(ids, at)
            raw, back = data.tobytes().replace(SPACE.encode(), b" "), back.tobytes()
            if len(raw) == len(data):
                same = [raw[a:b] == back[c:d] for a, b, c, d in zip(offs[:-1].tolist(), offs[1:].tolist(), places[:-1].tolist(), places[1:].tolist(), strict=True)]
            else:
                same = [(t or "").replace(SPACE, " ").encode() == back[c:d] for t, c, d in zip(rows.column(1).to_pylist(), places[:-1].tolist(), places[1:].tolist(), strict=True)]
            cuts = list(zip(at[:-1].tolist(), at[1:].tolist(), strict=True))
            little = ids.astype("<u4")
            cols = [rows.column(0).cast(pa.int64()), pa.array(np.diff(at)), pa.array([zlib.crc32(little[a:b]) for a, b in cuts], pa.int64()), pa.array(same, pa.bool_())]
            if with_ids:
                packed = ids.astype(kind)
                cols.append(pa.array([packed[a:b].tobytes() for a, b in cuts], pa.binary()))
            yield pa.RecordBatch.from_arrays(cols, ["doc_id", "n_tokens", "ids_crc32", "round_trip", *["ids"] * with_ids])

    return docs.select("doc_id", "text").mapInArrow(run, schema)


def run_query(spark: SparkSession, docs: DataFrame) -> DataFrame:
    return encoded(docs, with_ids=False)
