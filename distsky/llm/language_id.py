"""Language identification by segmentation-marginalised unigrams.

Each language has a probability for every piece of one fixed public vocabulary.  The likelihood of a
word (with a word-start mark) is the sum, over *all* ways to cut it into pieces, of the product of
their probabilities; the forward algorithm sums them in one pass, in logarithms where words are long, so that no
length loses its evidence.  All pieces of the vocabulary take part, whatever their length.  Pieces never cross white space,
so a text's log likelihood is the sum over its words, whole texts are scored, and a worker computes
each different word once.  Bytes without a piece have a small fixed probability of their own, so any
text can be segmented.

Training is expectation-maximisation: the forward-backward pass gives expected piece counts per
language.  It uses at most ``docs_per_language`` labelled documents of a language (those with the
smallest hash of the id) and the ``words_per_language`` most frequent words of these; both bounds
are parameters.  Everything else covers all rows.

Edge cases: null text, or text without a letter, is ``und`` with score 0; null labels are not learned
from; with no label at all everything is ``und``; ids may be null or repeated (rows stay rows, and rows of one id are
learned from together); an empty table gives an empty result; ties go to the language that sorts first; words of any
length count, in training too; other columns pass through, those named like a result are replaced.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from distsky.llm.shared import as_bytes, held, in_portions, words_column
from distsky.llm.word_table import WordTable
from distsky.sources.ship import ship

DOCS_PER_LANGUAGE = 400
WORDS_PER_LANGUAGE = 20_000
ROUNDS = 4
_SMOOTH = 0.02
_BYTE = 1e-7
#: the least probability of a piece; with it no product over a word of at most _LONG bytes leaves the range of a double
_LEAST = 1e-8
_LONG = 33
_BASE = np.uint64(0x100000001B3)
_SPREAD = np.uint64(0x9E3779B97F4A7C15)


def vocabulary_path() -> str:
    from distsky import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def load_pieces(path: str) -> list[bytes]:
    """The ordinary pieces of a sentencepiece model as bytes; the word-start mark becomes one blank."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    found = (model.id_to_piece(i).replace("▁", " ").encode() for i in range(model.get_piece_size()) if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i)))
    return sorted({p for p in found if p and p.strip()} | {p for p in (b" ",)})


class Pieces:
    """Hash table from substrings (by polynomial hash) to piece numbers; 0 means no piece."""

    def __init__(self, pieces: list[bytes], bits: int = 19):
        self.count, self.longest, self.bits = len(pieces), max(map(len, pieces)), bits
        self.number = {p: i + 1 for i, p in enumerate(pieces)}
        self.keys, self.values = np.zeros(1 << bits, np.uint64), np.zeros(1 << bits, np.int32)
        self.probes = 1
        for p, i in self.number.items():
            h = self.hash(p)
            slot, probe = self._slot(h), 1
            while self.values[slot]:
                slot, probe = (slot + 1) & ((1 << bits) - 1), probe + 1
            self.keys[slot], self.values[slot] = h, i
            self.probes = max(self.probes, probe)

    @staticmethod
    def hash(p: bytes) -> int:
        h = 0
        for b in p:
            h = (h * 0x100000001B3 + b + 1) & 0xFFFFFFFFFFFFFFFF
        return h

    def _slot(self, h: int) -> int:
        return ((h * 0x9E3779B97F4A7C15) & 0xFFFFFFFFFFFFFFFF) >> (64 - self.bits)

    def find(self, h: np.ndarray) -> np.ndarray:
        with np.errstate(over="ignore"):
            slot = (h * _SPREAD) >> np.uint64(64 - self.bits)
        found = self.values[slot]
        hit = self.keys[slot] == h
        open_ = np.nonzero((found != 0) & ~hit)
        found = np.where(hit, found, 0)
        for step in range(1, self.probes):
            if not len(open_[0]):
                break
            s = (slot[open_] + np.uint64(step)) & np.uint64((1 << self.bits) - 1)
            v, k = self.values[s], self.keys[s] == h[open_]
            found[tuple(x[k] for x in open_)] = v[k]
            go_on = (v != 0) & ~k
            open_ = tuple(x[go_on] for x in open_)
        return found

    def lattice(self, words: list[bytes]) -> list[np.ndarray]:
        """For words of one length L: at l-1, the piece numbers of all substrings of length l (n x (L-l+1)).
        A single byte without a piece has the number ``count + 1``."""
        length = len(words[0])
        chars = np.frombuffer(b"".join(words), np.uint8).reshape(-1, length).astype(np.uint64) + np.uint64(1)
        out, h = [], np.zeros_like(chars)
        for size in range(1, min(length, self.longest) + 1):
            with np.errstate(over="ignore"):
                h = h[:, : length - size + 1] * _BASE + chars[:, size - 1 :]
            found = self.find(h)
            out.append(np.where(found == 0, self.count + 1, found) if size == 1 else found)
        return out


def _marked(words: list[bytes]) -> list[bytes]:
    return [b" " + w for w in words]


def forward(lattice: list[np.ndarray], p: np.ndarray) -> np.ndarray:
    """alpha (n x (L+1) x languages): the total probability of all segmentations of each prefix."""
    n, length = lattice[0].shape
    alpha = np.zeros((n, length + 1, p.shape[1]))
    alpha[:, 0] = 1.0
    for end in range(1, length + 1):
        for size in range(1, min(end, len(lattice)) + 1):
            alpha[:, end] += alpha[:, end - size] * p[lattice[size - 1][:, end - size]]
    return alpha


def backward(lattice: list[np.ndarray], p: np.ndarray) -> np.ndarray:
    n, length = lattice[0].shape
    beta = np.zeros((n, length + 1, p.shape[1]))
    beta[:, length] = 1.0
    for start in range(length - 1, -1, -1):
        for size in range(1, min(length - start, len(lattice)) + 1):
            beta[:, start] += beta[:, start + size] * p[lattice[size - 1][:, start]]
    return beta


def arcs(word: bytes, pieces: Pieces, block: int = 1 << 16) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """All pieces in one word as (start, end, number), sorted by start, a block of starts at a time."""
    for a in range(0, len(word), block):
        some = word[a : a + block + pieces.longest - 1]
        own = min(block, len(word) - a)
        starts, ends, numbers = [], [], []
        for size, found in enumerate(pieces.lattice([some]), 1):
            at = np.flatnonzero(found[0, :own])
            starts.append(at + a)
            ends.append(at + a + size)
            numbers.append(found[0, at])
        start, end, number = (np.concatenate(x) for x in (starts, ends, numbers))
        order = np.argsort(start, kind="stable")
        yield start[order], end[order], number[order]


def _long_forward(word: bytes, pieces: Pieces, log_p: np.ndarray) -> np.ndarray:
    """log alpha ((L+1) x languages): the same recursion in logarithms, for a word of any length."""
    alpha = np.full((len(word) + 1, log_p.shape[1]), -np.inf)
    alpha[0] = 0
    for start, end, number in arcs(word, pieces):
        cuts = np.concatenate([[0], np.flatnonzero(np.diff(start)) + 1, [len(start)]]).tolist()
        step = log_p[number]
        for a, b in zip(cuts, cuts[1:], strict=False):
            to = end[a:b]  # different ends, as the sizes differ
            alpha[to] = np.logaddexp(alpha[to], alpha[start[a]] + step[a:b])
    return alpha


def _long_counts(word: bytes, pieces: Pieces, log_p: np.ndarray, weight: float, expected: np.ndarray) -> None:
    """Adds the expected counts of the pieces of one word (one language) to ``expected``."""
    alpha = _long_forward(word, pieces, log_p)[:, 0]
    beta = np.full(len(word) + 1, -np.inf)
    beta[-1] = 0
    for start, end, number in reversed(list(arcs(word, pieces))):
        step = log_p[number, 0]
        cuts = np.concatenate([[0], np.flatnonzero(np.diff(start)) + 1, [len(start)]]).tolist()
        for a, b in reversed(list(zip(cuts, cuts[1:], strict=False))):
            beta[start[a]] = np.logaddexp.reduce(step[a:b] + beta[end[a:b]])
        part = np.exp(alpha[start] + step + beta[end] - alpha[-1]) * weight
        expected[:, 0] += np.bincount(number, part, len(expected))


def word_scores(words: list[bytes], pieces: Pieces, p: np.ndarray) -> np.ndarray:
    """log likelihood of each word in each language."""
    out = np.zeros((len(words), p.shape[1]))
    log_p = np.log(np.maximum(p, 1e-300))
    by_length: dict[int, list[int]] = {}
    for i, w in enumerate(words):
        by_length.setdefault(len(w) + 1, []).append(i)
    for length, rows in by_length.items():
        for a in range(0, len(rows), 4096):
            some = rows[a : a + 4096]
            if length > _LONG:
                out[some] = [_long_forward(b" " + words[i], pieces, log_p)[-1] for i in some]
            else:
                out[some] = np.log(forward(pieces.lattice(_marked([words[i] for i in some])), p)[:, -1])
    return out


def fit(counts: dict[str, dict[bytes, int]], pieces: Pieces, rounds: int = ROUNDS) -> tuple[list[str], np.ndarray]:
    """EM per language -> (languages, probabilities: (count + 2) x languages; row 0 is zero)."""
    langs = sorted(counts)
    p = np.zeros((pieces.count + 2, len(langs)))
    for k, lang in enumerate(langs):
        groups: dict[int, tuple[list[bytes], list[int]]] = {}
        long = [(b" " + w, c) for w, c in counts[lang].items() if len(w) >= _LONG]
        for w, c in counts[lang].items():
            if 0 < len(w) < _LONG:
                ws, cs = groups.setdefault(len(w), ([], []))
                ws.append(w)
                cs.append(c)
        ready = [(pieces.lattice(_marked(ws)), np.array(cs, float)) for ws, cs in groups.values()]
        own = np.zeros((pieces.count + 2, 1))
        for lattice, c in ready:  # the start: how often each piece occurs at all
            for found in lattice:
                own[:, 0] += np.bincount(found.ravel(), np.repeat(c, found.shape[1]), len(own))
        for w, c in long:
            for _, _, number in arcs(w, pieces):
                own[:, 0] += np.bincount(number, minlength=len(own)) * c
        for step in range(rounds + 1):
            own[0] = own[-1] = 0
            own = np.maximum((own + _SMOOTH) / (own.sum() + _SMOOTH * pieces.count), _LEAST)
            own[0], own[-1] = 0, _BYTE
            if step == rounds:
                break
            expected = np.zeros_like(own)
            for lattice, c in ready:
                a, b = forward(lattice, own)[..., 0], backward(lattice, own)[..., 0]
                weight = c / a[:, -1]
                for size, found in enumerate(lattice, 1):
                    part = a[:, : a.shape[1] - size] * own[found, 0] * b[:, size:] * weight[:, None]
                    expected[:, 0] += np.bincount(found.ravel(), part.ravel(), len(own))
            log_own = np.log(np.maximum(own, 1e-300))
            for w, c in long:
                _long_counts(w, pieces, log_own, c, expected)
            own = expected
        p[:, k] = own[:, 0]
    return langs, p


def train(df: DataFrame, labelled: F.Column, path: str, text: str = "text", lang: str = "lang", id_col: str = "doc_id", docs_per_language: int = DOCS_PER_LANGUAGE, words_per_language: int = WORDS_PER_LANGUAGE, rounds: int = ROUNDS) -> tuple[list[str], np.ndarray]:
    """Fit on rows where ``labelled`` holds and the label is not null.  The choice of rows moves no text."""
    known = df.select(df[text].alias("li_text"), df[lang].alias("li_lang"), F.xxhash64(df[id_col]).alias("li_hash"), labelled.alias("li_known"))
    known = known.where(F.col("li_known") & F.col("li_lang").isNotNull() & F.col("li_text").isNotNull())
    # the smallest hashes of each language, in two steps: of each language and salt, then of the language
    salted = known.select("li_lang", "li_hash").distinct().withColumn("li_salt", F.pmod(F.col("li_hash"), F.lit(64)))
    some = salted.withColumn("li_n", F.row_number().over(Window.partitionBy("li_lang", "li_salt").orderBy("li_hash"))).where(F.col("li_n") <= docs_per_language)
    chosen = some.withColumn("li_n", F.row_number().over(Window.partitionBy("li_lang").orderBy("li_hash"))).where(F.col("li_n") <= docs_per_language).select("li_lang", "li_hash")
    sample = known.join(F.broadcast(chosen), ["li_lang", "li_hash"], "left_semi")  # at most docs_per_language hashes for each language
    words = sample.select("li_lang", F.explode(words_column(F.col("li_text"))).alias("li_w")).groupBy("li_lang", "li_w").count()
    top = Window.partitionBy("li_lang").orderBy(F.desc("count"), "li_w")  # the words of at most docs_per_language ids
    rows = words.withColumn("li_n", F.row_number().over(top)).where(F.col("li_n") <= words_per_language).select("li_lang", F.col("li_w").cast("binary").alias("li_w"), "count").toArrow()
    counts: dict[str, dict[bytes, int]] = {}
    for lang_, w, c in zip(*(rows.column(i).to_pylist() for i in range(3)), strict=True):
        counts.setdefault(lang_, {})[w] = c
    return fit(counts, Pieces(load_pieces(path)), rounds)


_ASCII_LETTER = re.compile(rb"[A-Za-z]")


def _scorer(path: str, p: np.ndarray) -> WordTable:
    """One word table for each worker and model."""

    def make() -> WordTable:
        pieces = Pieces(load_pieces(path))
        return WordTable(lambda ws: word_scores(ws, pieces, p))

    return held(("language scores", path, p.shape, p.tobytes()[:4096], float(p.sum())), make)


def has_letter(text: bytes) -> bool:
    return bool(_ASCII_LETTER.search(text)) or any(c.isalpha() for c in text.decode("utf-8", "replace"))


def classify(texts: list[bytes | None], langs: list[str], table: WordTable | None) -> tuple[list[str], list[float]]:
    """(language, posterior probability under equal priors) of each text; whole texts, all words looked up at once."""
    named, scores = ["und"] * len(texts), [0.0] * len(texts)
    rows = [i for i, t in enumerate(texts) if t and langs and has_letter(t)]
    if not rows:
        return named, scores
    split = [texts[i].split() for i in rows]
    begins = np.cumsum([0, *map(len, split)])[:-1]
    totals = np.add.reduceat(table.lookup([w for ws in split for w in ws]), begins, axis=0)
    best = totals.argmax(axis=1)
    posterior = 1 / np.exp(totals - totals.max(axis=1, keepdims=True)).sum(axis=1)
    for i, k, s in zip(rows, best.tolist(), posterior.tolist(), strict=True):
        named[i], scores[i] = langs[k], s
    return named, scores


def predict(df: DataFrame, model: tuple[list[str], np.ndarray], path: str, text: str = "text") -> DataFrame:
    """``df`` (every column but ``text`` as it is, then ``text``) with lang_pred and score."""
    from pyspark.sql.pandas.types import to_arrow_schema

    ship(df.sparkSession)
    langs, p = model
    kept = [c for c in df.columns if c not in ("lang_pred", "score")]
    schema = T.StructType([*[df.schema[c] for c in kept], T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())])
    arrow, at = to_arrow_schema(schema), kept.index(text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = _scorer(path, p) if langs else None
        for part in in_portions(batches, text):
            named, scores = classify(as_bytes(part.column(at)), langs, table)
            yield pa.RecordBatch.from_arrays([*[part.column(i) for i in range(len(kept))], pa.array(named, pa.string()), pa.array(scores, pa.float64())], schema=arrow)

    return df.select(*kept).mapInArrow(run, schema)
