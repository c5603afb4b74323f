"""SentencePiece encoding and decoding for merge-type (BPE) vocabularies.

The encoder keeps an agenda of adjacent symbol pairs ordered by score, then by place, and merges
the best pair until none is left; symbols outside the vocabulary fall back to bytes.  A merge
can only happen where some piece of the vocabulary has the two characters next to each other,
so a text falls apart into runs that are encoded alone and remembered (within a bound).  Every
word's ids are compared with the library when it enters the remembered table, and its text too
unless the pieces just spell it; so is, in whole, one text in 64 of each Arrow batch.  A difference fails the task.

Edge cases: null and empty texts give no ids and decode to an empty text; texts of any length
are worked run by run; U+2581 in a text decodes to a space, as in the library.
"""

from __future__ import annotations

import hashlib
import heapq
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .common import held, table, texts, trimmed

SPACE = "▁"
REMEMBERED = 250_000  # runs, and as many words, in each of the two generations that a Python worker keeps
OUT = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string, checked boolean"


class Agenda:
    """An encoder and decoder over the pieces and scores of a vocabulary."""

    def __init__(self, pieces: list[str], scores: list[float], byte_ids: dict[int, int], plain: list[bool], dummy_prefix: bool = True):
        self.ids = {p: i for i, p in enumerate(pieces) if plain[i]}
        self.pieces, self.scores, self.byte_ids = pieces, scores, byte_ids
        self.byte_of = {i: b for b, i in byte_ids.items()}
        self.dummy_prefix = dummy_prefix
        self.joins = {a + b for p in self.ids for a, b in zip(p, p[1:], strict=False)}
        # a word: a run of spaces, then others; pieces never have a space after another character
        if any(SPACE in p.lstrip(SPACE) for p in self.ids):
            raise ValueError("this vocabulary has pieces that reach over a space")
        self.words = re.compile(f"{SPACE}*[^{SPACE}]+|{SPACE}+").findall
        self.rank = {p: -scores[i] for p, i in self.ids.items()}
        self.seen = [p.replace(SPACE, " ") for p in pieces]
        self.runs: dict[str, tuple[int, ...]] = {}
        self.known: dict[str, str] = {}  # ids of words that decode to themselves, joined by commas
        self.old_runs, self.old_known = {}, {}
        self.library = None  # what words are compared with
        self.fresh: list[tuple[str, list[int], str]] = []  # those that wait for it

    @classmethod
    def from_model(cls, path: str) -> Agenda:
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        n = sp.get_piece_size()
        pieces, scores = [sp.id_to_piece(i) for i in range(n)], [sp.get_score(i) for i in range(n)]
        special = [sp.is_byte(i) or sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i) for i in range(n)]
        byte_ids = {int(pieces[i][3:5], 16): i for i in range(n) if sp.is_byte(i)}
        if len(byte_ids) != 256:
            raise ValueError("the vocabulary has no byte pieces")
        return cls(pieces, scores, byte_ids, [not s for s in special])

    def merge(self, run: str) -> tuple[int, ...]:
        """Ids of one run."""
        symbols: list[str | None] = list(run)
        n = len(symbols)
        left, right = list(range(-1, n - 1)), list(range(1, n + 1))
        ids, rank = self.ids, self.rank
        agenda = [(k, i, i + 1, 2) for i in range(n - 1) if (k := rank.get(run[i : i + 2])) is not None]
        heapq.heapify(agenda)
        while agenda:
            _, i, j, size = heapq.heappop(agenda)
            a, b = symbols[i], symbols[j] if j < n else None
            if a is None or b is None or right[i] != j or len(a) + len(b) != size:
                continue  # one of the two has been merged meanwhile
            symbols[i], symbols[j] = (whole := a + b), None
            right[i] = after = right[j]
            if after < n:
                left[after] = i
                k = rank.get(whole + symbols[after])
                if k is not None:
                    heapq.heappush(agenda, (k, i, after, size + len(symbols[after])))
            before = left[i]
            if before >= 0:
                k = rank.get(symbols[before] + whole)
                if k is not None:
                    heapq.heappush(agenda, (k, before, i, size + len(symbols[before])))
        out: list[int] = []
        for s in symbols:
            if s is not None:
                k = ids.get(s)
                out.extend([k] if k is not None else map(self.byte_ids.__getitem__, s.encode()))
        return tuple(out)

    def word(self, word: str) -> tuple[str, str]:
        """A word's ids joined by commas, and what they decode to."""
        got = self.old_known.get(word)
        if got is not None:
            self.known[word] = got
            return got, word.replace(SPACE, " ")
        joins, runs, at = self.joins, self.runs, 0
        ids: list[int] = []
        for i in range(1, len(word) + 1):
            if i == len(word) or word[i - 1 : i + 1] not in joins:
                got = runs.get(run := word[at:i])
                if got is None:
                    got = self.old_runs.get(run) or self.merge(run)
                    if len(run) <= 40:
                        if len(runs) >= REMEMBERED:
                            self.old_runs, self.runs = runs, {}
                            runs = self.runs
                        runs[run] = got
                ids.extend(got)
                at = i
        text, got = self.surface(ids), ",".join(map(str, ids))
        if self.library is not None and word != SPACE:
            self.fresh.append((word, ids, text))
        if len(word) <= 80 and text == word.replace(SPACE, " "):
            if len(self.known) >= REMEMBERED:
                self.old_known, self.known = self.known, {}
            self.known[word] = got
        return got, text

    def verify(self) -> None:
        """Compares the words that are new since the last time with the library."""
        if not self.fresh:
            return
        # words begin with a space and end with another sign, so that end to end they are a text whose words they are
        whole = [f for f in self.fresh if f[0][-1] != SPACE]
        for some in [whole[i : i + 64] for i in range(0, len(whole), 64)] + [[f] for f in self.fresh if f[0][-1] == SPACE]:
            if self.library.encode("".join([f[0] for f in some])[1:].replace(SPACE, " "), add_bos=False, add_eos=False) != [k for f in some for k in f[1]]:
                raise ValueError("the library gives other ids for one of " + " ".join(repr(f[0][:40]) for f in some))
        odd = [f for f in self.fresh if f[2] != f[0].replace(SPACE, " ")]
        if odd and self.library.decode([f[1] for f in odd], num_threads=1) != [f[2][1:] for f in odd]:
            raise ValueError("the library decodes otherwise one of " + " ".join(repr(f[0][:40]) for f in odd[:64]))
        self.fresh.clear()

    def surface(self, ids: list[int]) -> str:
        """The text of ids, before the space that encoding put in front is taken away."""
        if self.byte_of.keys().isdisjoint(ids):
            return "".join([self.seen[i] for i in ids])
        out, held = [], bytearray()
        for i in ids:
            if i in self.byte_of:
                held.append(self.byte_of[i])
                continue
            if held:
                out.append(held.decode("utf-8", "replace"))
                held.clear()
            out.append(self.seen[i])
        if held:
            out.append(held.decode("utf-8", "replace"))
        return "".join(out)

    def coded(self, text: str) -> tuple[str, str]:
        """The text's ids joined by commas, and what they decode to."""
        if not text:
            return "", ""
        words = self.words((SPACE if self.dummy_prefix else "") + text.replace(" ", SPACE))
        got, odd = list(map(self.known.get, words)), {}
        if None in got:
            for i, g in enumerate(got):
                if g is None:
                    got[i], seen = self.word(w := words[i])
                    if seen != w.replace(SPACE, " "):
                        odd[i] = seen
        if not odd:  # every word decodes to itself
            return ",".join(got), text.replace(SPACE, " ")
        decoded = "".join([odd.get(i) or w.replace(SPACE, " ") for i, w in enumerate(words)])
        return ",".join(got), decoded[1:] if self.dummy_prefix and decoded.startswith(" ") else decoded

    def encode(self, text: str) -> list[int]:
        ids = self.coded(text)[0]
        return list(map(int, ids.split(","))) if ids else []

    def decode(self, ids: list[int]) -> str:
        text = self.surface(ids)
        return text[1:] if self.dummy_prefix and text.startswith(" ") else text


def _load(path: str):
    """Once a Python worker: the agenda and the library's processor."""
    import sentencepiece

    def make():
        agenda, agenda.library = Agenda.from_model(path), sentencepiece.SentencePieceProcessor(model_file=path)
        return agenda

    return held(f"sentencepiece {path}", make)


def encode_decode(docs: DataFrame, model: str, check_every: int = 64) -> DataFrame:
    """Digests of every document's ids and of what they decode to.

    Words are compared with the library as they come up; in each Arrow batch every check_every-th
    text is encoded and decoded by it as a whole too.  model: a path that every executor can read.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        agenda = _load(model)
        library = agenda.library
        for batch in batches:
            cols: list[list] = [[], [], [], [], []]
            for k, (doc, raw) in enumerate(zip(batch.column(0).to_pylist(), batch.column(1), strict=True)):
                text = raw.as_py().decode("utf-8", "replace")
                ids, decoded = agenda.coded(text)
                if checked := k % check_every == 0:
                    own = library.encode(text, add_bos=False, add_eos=False)
                    if ids != ",".join(map(str, own)) or decoded != library.decode(own):
                        raise ValueError(f"document {doc}: the library's ids or text differ")
                for c, v in zip(cols, (doc, ids.count(",") + 1 if ids else 0, hashlib.sha256(ids.encode()).hexdigest(), hashlib.sha256(decoded.encode()).hexdigest(), checked), strict=True):
                    c.append(v)
            agenda.verify()
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.bool_()), strict=True)], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", "checked"])

    return texts(docs).mapInArrow(trimmed(run), OUT)


def tokenize(docs: DataFrame, model: str) -> DataFrame:
    """doc_id, ids and their number, and whether decoding gives the text back, for every whole text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        agenda = _load(model)
        for batch in batches:
            ids, same = [], []
            for raw in batch.column(1):
                text = raw.as_py().decode("utf-8", "replace")
                own, decoded = agenda.coded(text)
                ids.append(list(map(int, own.split(","))) if own else [])
                same.append(decoded == text)
            agenda.verify()
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([len(i) for i in ids], pa.int64()), pa.array(ids, pa.list_(pa.int32())), pa.array(same)], ["doc_id", "n_tokens", "ids", "round_trip"])

    return texts(docs).mapInArrow(trimmed(run), "doc_id long, n_tokens long, ids array<int>, round_trip boolean")


def default_model() -> str:
    from graphalign import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def op6_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode_decode(table(spark, sf_dir, "documents"), default_model())
