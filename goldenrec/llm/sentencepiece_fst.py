"""SentencePiece encoding and decoding as a weighted finite-state transducer.

A model file is compiled once per worker into machines that are composed with each input:

* the normaliser (:class:`Normaliser`): the model's character map as a byte trie of which the longest match is rewritten,
  blanks folded and trimmed if the model says so, the meta symbol for blanks and one in front;
* the lexicon: an arc per piece, weighted by its negated score; user-defined pieces, which win wherever they match; and
  byte-fallback arcs for characters without a piece;
* for merge-trained (BPE) models, a bigram acceptor over pieces, whose arcs weigh nothing or infinitely much. Two pieces may
  follow each other only if merging their joined text would leave just these two; a segmentation all of whose neighbours may
  is the one that merging gives. Score-trained (unigram) models need no such acceptor.

The composed machine's states are positions, with the last piece where the acceptor needs it. Its shortest path in the
tropical semiring (weights add along a path, the least of paths counts) is the encoding, and equals the library's.

No piece has the meta symbol after another character, so every path passes the state before each word: the shortest
path of a text is the sequence of its words' shortest paths, which a bounded memo keeps per worker.
"""

from __future__ import annotations

import re
import struct
from collections.abc import Iterator
from functools import cache, lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from goldenrec.llm.common import fresh, table

MODEL = "/opt/tokenizers/piece_bpe_32k.model"
META = "▁"
#: Words whose paths a worker keeps unless told otherwise, some 220 bytes each, and the longest of them in characters.
MEMO, MEMO_CHARS = 1_000_000, 48
#: The tropical semiring's zero: the weight of no path.
NO_PATH = float("inf")


class Normaliser:
    """The first machine: texts as the pieces see them.

    A character map is a double-array trie of byte strings, an array of 32-bit units, followed by the zero-ended strings they
    become. The longest entry that matches is rewritten, else one character is copied; user-defined pieces are copied whole.
    """

    def __init__(self, spec, protected: list[str]):
        self.fold, self.escape, self.dummy = spec.remove_extra_whitespaces, spec.escape_whitespaces, spec.add_dummy_prefix
        self.units, self.strings = np.empty(0, np.uint32).tolist(), b""
        if blob := spec.precompiled_charsmap:
            (size,) = struct.unpack_from("<I", blob)
            self.units, self.strings = np.frombuffer(blob, "<u4", size // 4, 4).tolist(), blob[4 + size :]
        self.protected = re.compile("|".join(map(re.escape, sorted(protected, key=len, reverse=True)))) if protected else None
        self.blank = META if self.escape else " "

    def _longest(self, data: bytes, at: int) -> tuple[int, bytes] | None:
        """Length and rewriting of the longest entry of the map that ``data`` has at a place."""
        units, found = self.units, None
        node = (units[0] >> 10) << ((units[0] & 512) >> 6)
        for i in range(at, len(data)):
            node ^= data[i]
            unit = units[node]
            if unit & 0x800000FF != data[i]:
                break
            node ^= (unit >> 10) << ((unit & 512) >> 6)
            if unit >> 8 & 1:
                found = i + 1 - at, units[node] & 0x7FFFFFFF
        return found and (found[0], self.strings[found[1] : self.strings.index(0, found[1])])

    def rewritten(self, text: str) -> str:
        """The text after the character map alone."""
        if not self.units:
            return text
        data, out, at = text.encode(), [], 0
        while at < len(data):
            match = self._longest(data, at)
            if match is None:
                step = 1
                while at + step < len(data) and data[at + step] & 0xC0 == 0x80:
                    step += 1
                match = step, data[at : at + step]
            out.append(match[1])
            at += match[0]
        return b"".join(out).decode()

    def __call__(self, text: str) -> str:
        """Rewritten, blanks folded and escaped; without the meta symbol that goes in front."""
        if self.units:
            if self.protected is None:
                text = self.rewritten(text)
            else:
                ends = [0, *(x for m in self.protected.finditer(text) for x in m.span()), len(text)]
                text = "".join(text[a:b] if i % 2 else self.rewritten(text[a:b]) for i, (a, b) in enumerate(zip(ends, ends[1:], strict=False)))
        if self.fold:
            text = re.sub(" +", " ", text).strip(" ")
        return text.replace(" ", self.blank)


class Transducer:
    """The compiled machine of one model file."""

    def __init__(self, model: bytes):
        from sentencepiece import sentencepiece_model_pb2 as pb

        proto = pb.ModelProto.FromString(model)
        spec, kinds = proto.normalizer_spec, pb.ModelProto.SentencePiece
        own = [(i, p.piece) for i, p in enumerate(proto.pieces) if p.type == kinds.USER_DEFINED]
        self.normaliser = Normaliser(spec, [p for _, p in own])
        self.prefix = self.normaliser.blank if spec.add_dummy_prefix else ""
        self.merging = proto.trainer_spec.model_type == pb.TrainerSpec.BPE
        if not self.merging and proto.trainer_spec.model_type != pb.TrainerSpec.UNIGRAM:
            raise ValueError("word and character models need no segmentation")
        if proto.trainer_spec.treat_whitespace_as_suffix:
            raise ValueError("models whose blanks end words are not supported")
        self.unknown = next(i for i, p in enumerate(proto.pieces) if p.type == kinds.UNKNOWN)
        self.bytes_ = {int(p.piece[1:-1], 16): i for i, p in enumerate(proto.pieces) if p.type == kinds.BYTE}
        self.out = [bytes([int(p.piece[1:-1], 16)]) if p.type == kinds.BYTE else b"" if p.type in (kinds.CONTROL, kinds.UNKNOWN) else p.piece.replace(META, " ").encode() for p in proto.pieces]
        normal = [(i, p.piece, p.score) for i, p in enumerate(proto.pieces) if p.type == kinds.NORMAL]
        scores = [score for _, _, score in normal]
        self.cost = {i: -score for i, _, score in normal}
        self.unknown_cost = 10 - min(scores, default=0)
        self.arcs: dict[str, int] = {p: i for i, p, _ in normal}
        self.text = {i: p for i, p, _ in normal}
        self.halves: dict[int, tuple[int, int]] = {}
        self.pairs: dict[tuple[int, int], bool] = {}
        if self.merging:
            self.users = {p: i for i, p in own}  # cut out before anything merges
            self._compile_merges(normal)
        else:
            self.users = {}
            for i, p in own:  # a bonus a byte makes each win wherever it matches
                self.arcs[p], self.text[i], self.cost[i] = i, p, 0.1 - len(p.encode()) * max(scores, default=0)
            self._measure(self.arcs)
        self.cut = re.compile("(" + "|".join(map(re.escape, sorted(self.users, key=len, reverse=True))) + ")").split if self.users else None
        joined = {c for p in self.text.values() if len(p) > 1 for c in p}
        alone = "".join(re.escape(chr(c)) for c in range(32) if chr(c) not in joined)
        splits = self.normaliser.escape and not any(META in p.lstrip(META) for p in self.text.values())
        self.words = re.compile(f"{META}*[^{META}{alone}]+|{META}+" + (f"|[{alone}]" if alone else "") if splits else r"(?s).+").findall
        self.memo = _Memo(self)

    def _measure(self, pieces) -> None:
        """By the last two characters, the longest piece that ends in them."""
        self.reach: dict[str, int] = {}
        for p in pieces:
            self.reach[p[-2:]] = max(len(p), self.reach.get(p[-2:], 1))

    def _compile_merges(self, normal: list[tuple[int, str, float]]) -> None:
        """Admit pieces in order of score; each but a character must come out of exactly two admitted before it."""
        self._measure(self.arcs)
        order = sorted((x for x in normal if len(x[1]) > 1), key=lambda x: (-x[2], x[0]))  # of equal scores the smaller id
        self.rank = {i: -1 for i, p, _ in normal if len(p) == 1} | {x[0]: n for n, x in enumerate(order)}
        self.arcs = {p: i for i, p, _ in normal if len(p) == 1}
        for i, p, _ in order:
            path = self.shortest_path(p)
            if len(path) == 2 and self.unknown not in path:
                self.halves[i] = tuple(path)
                for cut in range(1, len(p)):  # what joins to this piece may no longer stand side by side
                    self.pairs[self.arcs.get(p[:cut], -1), self.arcs.get(p[cut:], -1)] = False
                self.arcs[p] = i
        self.pairs.clear()

    def may_follow(self, left: int, right: int) -> bool:
        """The bigram acceptor: does merging the joined text of two pieces leave these two?

        Before a piece is whole, shorter ones touch the boundary: the right parts of the left piece and the left parts of
        the right one. Going back in time from the last merge, each pair that met there must not have had a merge due
        earlier than the merge that ended it; of equal merges the leftmost comes first.
        """
        key = (left, right)
        known = self.pairs.get(key)
        if known is None:
            known = self.pairs[key] = self._meet(left, right)
        return known

    def _meet(self, a: int, b: int) -> bool:
        arcs, text, rank, halves = self.arcs, self.text, self.rank, self.halves
        end_a = end_b = float("inf")
        while True:
            merged = arcs.get(text[a] + text[b])
            if merged is not None and rank[merged] < end_a and rank[merged] <= end_b:
                return False
            if rank[a] > rank[b] if rank[a] != rank[b] else a in halves:
                if a not in halves:
                    return True
                end_a, a = rank[a], halves[a][1]
            elif b in halves:
                end_b, b = rank[b], halves[b][0]
            else:
                return True

    def shortest_path(self, text: str) -> list[int]:
        """Ids on the path of least weight over the text; the unknown id stands for a character without a piece.

        A state is a position, with the piece that ends there if neighbours must fit each other; it keeps the least weight of
        its paths, that path's last piece and where it began. Under the acceptor one path at most has a finite weight up to
        any position, so the first one found there is the least. Of equal weights the longer last piece wins.
        """
        get, reach, pairs, cost, none, merging = self.arcs.get, self.reach.get, self.pairs, self.cost, self.unknown, self.merging
        least, last, begun = [0.0], [none], [0]
        for end in range(1, len(text) + 1):
            weight, piece_here, start_here = NO_PATH, none, end - 1
            for start in range(max(0, end - reach(text[max(0, end - 2) : end], 1)), end):
                piece = get(text[start:end])
                if piece is None:
                    if start < end - 1 or weight < NO_PATH:
                        continue
                    piece, arc = none, self.unknown_cost
                else:
                    arc = cost[piece]
                    if merging and (before := last[start]) != none and not ((fits := pairs.get((before, piece))) or fits is None and self.may_follow(before, piece)):
                        continue  # an arc of infinite weight
                total = least[start] + arc
                if total < weight:
                    weight, piece_here, start_here = total, piece, start
                    if merging:
                        break
            least.append(weight)
            last.append(piece_here)
            begun.append(start_here)
        path, at = [], len(text)
        while at > 0:
            path.append(last[at])
            at = begun[at]
        return path[::-1]

    def path_of_word(self, word: str) -> bytes:
        """Ids of a word as little-endian int32, characters without a piece spelt in bytes."""
        ids, at = [], 0
        for piece in self.shortest_path(word):
            if piece == self.unknown:
                ids += [self.bytes_[b] for b in word[at].encode()] if self.bytes_ else [piece]
                at += 1
            else:
                ids.append(piece)
                at += len(self.text[piece])
        return np.array(ids, dtype="<i4").tobytes()

    def encode(self, text: str) -> bytes:
        if not text:
            return b""
        text = self.normaliser(text)
        if not text:
            return b""
        text = self.prefix + text
        if self.cut is None:
            return b"".join(map(self.memo.__getitem__, self.words(text)))
        parts = self.cut(text)  # user-defined pieces at odd places
        return b"".join(np.array([self.users[p]], dtype="<i4").tobytes() if i % 2 else b"".join(map(self.memo.__getitem__, self.words(p))) for i, p in enumerate(parts))

    def decode(self, ids: list[int]) -> str:
        text = b"".join(map(self.out.__getitem__, ids)).decode("utf-8", "replace")
        return text[1:] if self.prefix and text.startswith(" ") else text

    def decoded(self, text: str) -> str:
        """What decoding an encoded text should give: the normalised text, meta symbols as blanks."""
        return self.normaliser(text).replace(META, " ")


class _Memo(dict):
    """Paths by word; what doesn't fit is computed anew, so frequent words, which come early, stay."""

    def __init__(self, machine: Transducer):
        self.machine, self.most = machine, MEMO

    def __missing__(self, word: str) -> bytes:
        path = self.machine.path_of_word(word)
        if len(self) < self.most and len(word) <= MEMO_CHARS:
            self[word] = path
        if len(self.machine.pairs) > 250_000:
            self.machine.pairs.clear()
        return path


@lru_cache(maxsize=2)
def compiled(model: bytes) -> Transducer:
    return Transducer(model)


@cache
def model_bytes(path: str) -> bytes:
    with open(path, "rb") as f:
        return f.read()


def _encode(batches: Iterator[pa.RecordBatch], model: bytes, check: bool, memo: int) -> Iterator[pa.RecordBatch]:
    machine = compiled(model)
    machine.memo.most = memo
    for whole in batches:
        for at in range(0, whole.num_rows, 512):
            batch = whole.slice(at, 512)
            texts = [t.as_py() or "" for t in batch.column(batch.num_columns - 1)]
            paths = [machine.encode(t) for t in texts]
            offsets = np.concatenate([[0], np.cumsum([len(p) // 4 for p in paths])]).astype(np.int32)
            ids = np.frombuffer(b"".join(paths), dtype="<i4")
            out = [pa.ListArray.from_arrays(pa.array(offsets), pa.array(ids, type=pa.int32())), pa.array(np.diff(offsets), type=pa.int32())]
            if check:
                flat = ids.tolist()
                out.append(pa.array([machine.decode(flat[s:e]) == machine.decoded(t) for t, s, e in zip(texts, offsets[:-1], offsets[1:], strict=True)]))
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], *out], names=[*batch.schema.names[:-1], *["token_ids", "n_tokens", "round_trip"][: len(out)]])


def encode(docs: DataFrame, text: str = "text", model: str = MODEL, check: bool = False, memo: int = MEMO) -> DataFrame:
    """``docs`` without its text but with token_ids and n_tokens, and with ``check`` whether decoding gave the normalised text back.

    Null and empty texts have no tokens; a literal meta symbol in a text decodes as a blank, as in the library, and counts
    as a round trip. Rows are independent of each other, so ties and repeated rows need no rule; an empty table gives an
    empty result; clashing names get an underscore. ``memo`` words' paths are kept by a worker, which saves time alone.
    """
    kept = [c for c in docs.columns if c != text]
    names = fresh(kept, "token_ids", "n_tokens", "round_trip")[: 3 if check else 2]
    source, data = docs.select(*kept, text), model_bytes(model)
    plain = [f"c{i}" for i in range(len(kept))]
    fields = ", ".join([f"{p} {docs.schema[c].dataType.simpleString()}" for p, c in zip(plain, kept, strict=True)] + ["token_ids array<int>", "n_tokens int", "round_trip boolean"][: 2 + check])
    return source.toDF(*plain, "text").mapInArrow(lambda it: _encode(it, data, check, memo), fields).toDF(*kept, *names)


def _decode(batches: Iterator[pa.RecordBatch], model: bytes) -> Iterator[pa.RecordBatch]:
    machine = compiled(model)
    for batch in batches:
        yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array([machine.decode([i for i in x if i is not None]) if (x := ids.as_py()) is not None else None for ids in batch.column(batch.num_columns - 1)], type=pa.string())], names=[*batch.schema.names[:-1], "text"])


def decode(rows: DataFrame, ids: str = "token_ids", model: str = MODEL) -> DataFrame:
    """``rows`` with the text of their ids in place of the ids; null ids give null, null elements are skipped."""
    kept, data = [c for c in rows.columns if c != ids], model_bytes(model)
    plain, name = [f"c{i}" for i in range(len(kept))], fresh([c for c in rows.columns if c != ids], "text")
    fields = ", ".join([f"{p} {rows.schema[c].dataType.simpleString()}" for p, c in zip(plain, kept, strict=True)] + ["text string"])
    return rows.select(*kept, ids).toDF(*plain, "ids").mapInArrow(lambda it: _decode(it, data), fields).toDF(*kept, *name)


def op3_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode(table(spark, sf_dir, "documents").select("doc_id", "text"), check=True)


QUERIES = {"op3_sentencepiece": op3_sentencepiece}
ORACLES: dict[str, str] = {}
