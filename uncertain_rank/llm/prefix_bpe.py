"""Byte-pair tokenisation by a prefix table, with decoding.

The final token of every prefix of a text is unique, and a token may end a
prefix exactly if merging it together with the final token of the shorter prefix
gives those two tokens back.  An automaton lists the tokens that end at each
place; one that passes this test is stored; ids are read off from the end.

The vocabulary is that of a merge-type model with byte fallback, an identity
normaliser and one space put before the text.  Null counts as empty; an empty
text has no ids.  A character that no piece holds becomes its UTF-8 bytes.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from functools import lru_cache
from operator import add

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame

from uncertain_rank.llm.scale import small_batches

SPACE = "▁"


def load_vocabulary(model_path: str) -> tuple[list[str], list[float], list[str]]:
    """Pieces, scores and kinds ('piece', 'byte' or 'control') of a model file."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=model_path)
    n = model.get_piece_size()
    kinds = ["byte" if model.is_byte(i) else "control" if model.is_control(i) or model.is_unknown(i) else "piece" for i in range(n)]
    return [model.id_to_piece(i) for i in range(n)], [model.get_score(i) for i in range(n)], kinds


class PrefixTokenizer:
    """Encodes and decodes under one vocabulary; keeps a bounded memo of segments."""

    def __init__(self, vocabulary: tuple[list[str], list[float], list[str]], memo_size: int = 500_000):
        self.pieces, self.scores, kinds = vocabulary
        self.ids = {p: i for i, p in enumerate(self.pieces) if kinds[i] == "piece"}
        self.byte_ids = {int(p[3:5], 16): i for i, p in enumerate(self.pieces) if kinds[i] == "byte"}
        self.byte_of = {i: b for b, i in self.byte_ids.items()}
        self.sizes = [len(p) for p in self.pieces]
        self.unknown = kinds.index("control") if "control" in kinds else 0
        self.controls = {i for i, k in enumerate(kinds) if k == "control"}
        if any(SPACE in p.lstrip(SPACE) for p in self.ids):
            raise ValueError("a piece holds a space after another character; segments would not be independent")
        self.automaton = ahocorasick.Automaton()
        for piece, i in self.ids.items():
            self.automaton.add_word(piece, (i, len(piece)))
        self.automaton.make_automaton()
        self.alphabet = {c for p in self.ids for c in p}
        self.joined = {p[k : k + 2] for p in self.ids for k in range(len(p) - 1)}
        # No merge crosses the start of a run of spaces, nor a line end that no piece holds.
        self.cut = re.compile(rf"{SPACE}+[^{SPACE}]*" if "\n" in self.alphabet else rf"{SPACE}+[^{SPACE}\n]*|\n|[^{SPACE}\n]+")
        self.stable_alone = lru_cache(None)(lambda t: self._merge(self.pieces[t]) == [t])
        self.stable_pair = lru_cache(1 << 20)(lambda t, u: self._merge(self.pieces[t] + self.pieces[u]) == [t, u])
        self.memo: dict[str, str] = {}
        self.memo_size = memo_size
        self.plain = True

    def _merge(self, text: str) -> list[int]:
        """The model's merge order, on the few characters of one or two pieces."""
        parts = list(text)
        while True:
            best, at = None, -1
            for k in range(len(parts) - 1):
                i = self.ids.get(parts[k] + parts[k + 1])
                if i is not None and (best is None or self.scores[i] > best):
                    best, at = self.scores[i], k
            if best is None:
                return [self.ids.get(p, -1) for p in parts]
            parts[at : at + 2] = [parts[at] + parts[at + 1]]

    def _known(self, text: str) -> list[int]:
        last: list[int] = [-1] * (len(text) + 1)
        stable = self.stable_pair
        for end, (token, size) in self.automaton.iter(text):
            end += 1
            if last[end] < 0:
                before = last[end - size]
                if stable(before, token) if before >= 0 else end == size and self.stable_alone(token):
                    last[end] = token
        out, at, sizes = [], len(text), self.sizes
        while at:
            out.append(last[at])
            at -= sizes[last[at]]
        out.reverse()
        return out

    def segment_ids(self, segment: str) -> list[int]:
        out, run = [], []
        for c in segment:
            if c in self.alphabet:
                run.append(c)
                continue
            if run:
                out += self._known("".join(run))
                run = []
            out += [self.byte_ids.get(b, self.unknown) for b in c.encode()]
        return out + self._known("".join(run)) if run else out

    def segments(self, text: str | None) -> list[str]:
        return self.cut.findall(SPACE + text.replace(" ", SPACE)) if text else []

    def encode(self, text: str | None) -> list[int]:
        return [i for s in self.segments(text) for i in self.segment_ids(s)]

    def _decoded(self, ids: list[int]) -> str:
        out, raw = [], bytearray()
        for i in ids:
            if i in self.byte_of:
                raw.append(self.byte_of[i])
                continue
            if raw:
                out.append(_bytes_text(raw))
                raw = bytearray()
            out.append(" ⁇ " if i == self.unknown else "" if i in self.controls else self.pieces[i].replace(SPACE, " "))
        return "".join(out) + (_bytes_text(raw) if raw else "")

    def decode(self, ids: list[int]) -> str:
        text = self._decoded(ids)
        return text[1:] if ids and self.pieces[ids[0]].startswith(SPACE) else text

    def _remember(self, segment: str) -> str:
        """The segment's ids, kept if it is short; notes if they do not decode to the segment itself."""
        if self.alphabet.issuperset(segment):
            joined = self.joined
            at = [k for k, pair in enumerate(map(add, segment, segment[1:]), 1) if pair not in joined]
            if at:  # no piece spans these places: each part stands alone
                get, miss = self.memo.get, self._remember
                found = ",".join([get(s) or miss(s) for s in map(segment.__getitem__, map(slice, [0, *at], [*at, None]))])
            else:
                ids = self._known(segment)
                found = ",".join(map(str, ids))
                self.plain &= "".join(map(self.pieces.__getitem__, ids)) == segment
        else:
            ids = self.segment_ids(segment)
            found = ",".join(map(str, ids))
            self.plain &= self._decoded(ids) == segment.replace(SPACE, " ")
        if len(segment) <= 64:
            if len(self.memo) >= self.memo_size:
                self.memo.clear()
            self.memo[segment] = found
        return found

    def summary(self, text: str | None) -> tuple[int, str, str]:
        """Number of ids, ids joined by commas, and the text that they decode to."""
        get, miss = self.memo.get, self._remember
        segments = self.segments(text)
        ids = ",".join([get(s) or miss(s) for s in segments])
        # As long as every segment seen decodes to itself, so does the whole.
        decoded = "".join(segments)[1:].replace(SPACE, " ") if self.plain else self.decode(list(map(int, ids.split(","))) if ids else [])
        return ids.count(",") + 1 if ids else 0, ids, decoded


_SHARED: dict[int, PrefixTokenizer] = {}


def shared_tokenizer(vocabulary: tuple[list[str], list[float], list[str]]) -> PrefixTokenizer:
    """One tokenizer for each vocabulary and process, so that a worker's memo outlives its tasks."""
    key = hash(tuple(map(tuple, vocabulary)))
    if key not in _SHARED:
        _SHARED.clear()
        _SHARED[key] = PrefixTokenizer(vocabulary)
    return _SHARED[key]


def _bytes_text(raw: bytearray) -> str:
    return bytes(raw).decode("utf-8", "replace")


def tokenize(docs: DataFrame, model_path: str, text: str = "text", ids: str = "token_ids", decoded: str = "decoded_text") -> DataFrame:
    """``docs`` with an array of ids and the decoded text; columns of those names are replaced."""
    small_batches(docs.sparkSession)
    vocabulary = load_vocabulary(model_path)
    source = docs.drop(*[c for c in docs.columns if c.lower() in (ids.lower(), decoded.lower())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer = shared_tokenizer(vocabulary)
        for batch in batches:
            rows = [tokenizer.encode(t) for t in batch.column(batch.schema.get_field_index(text)).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [*batch.columns, pa.array(rows, pa.list_(pa.int32())), pa.array([tokenizer.decode(r) for r in rows], pa.string())],
                names=[*batch.schema.names, ids, decoded],
            )

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in source.schema.fields)
    return source.mapInArrow(run, f"{fields}, `{ids}` array<int>, `{decoded}` string")


def token_digests(docs: DataFrame, model_path: str) -> DataFrame:
    """doc_id, n_tokens, and digests of the ids and of the decoded text."""
    small_batches(docs.sparkSession)
    vocabulary = load_vocabulary(model_path)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer = shared_tokenizer(vocabulary)
        for batch in batches:
            counts, ids, texts = [], [], []
            for value in batch.column(1):
                n, joined, decoded = tokenizer.summary(value.as_py())
                counts.append(n)
                ids.append(hashlib.sha256(joined.encode()).hexdigest())
                texts.append(hashlib.sha256(decoded.encode()).hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(counts, pa.int64()), pa.array(ids), pa.array(texts)], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
