"""Operator 3: scoring texts with a causal self-attention model written in numpy.

The model reads subword ids in windows of ``WINDOW`` that overlap by ``WINDOW - STRIDE``. A subword's
embedding is its distribution over ``STATES`` hidden states, and each state has a distribution of the next
subword; both come from expectation-maximisation over the counts of all pairs of neighbouring subwords
of the training texts. One head of masked attention over the embeddings seen so far, and the last
subword itself, give the weights of the states at each place; their mixture is the prediction. The
attention is trained by gradient steps over all training texts, in every partition, and averaged. A
word's probability is the product of its subwords', mixed at one tuned rate with its add-one share of all
training tokens."""

from __future__ import annotations

from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from featshard.llm.common import stage, stage_by
from featshard.llm.encoders import _BYTE_CHARS, _SPACE, Known, encoder, is_plain

WINDOW, STRIDE, WIDTH, STATES = 16, 14, 8, 32
#: Rounds of expectation-maximisation; rounds that add the tuning texts' pairs at the end.
EM_ROUNDS, LAST_ROUNDS = 32, 2
#: One training text in TUNING_SHARE (by hash) tunes the mixing rate before the model learns from it, too.
TUNING_SHARE, DEFAULT_RATE = 16, 0.3
RATE, TRAIN_BATCH, SCORE_BATCH, LEAST_STEPS = 0.02, 256, 128, 240
HEAD_WORDS, HEAD_BYTES, SLICE_BYTES, PAIRS_PER_TASK = 262_144, 32, 8 << 20, 2_000_000
GRID = np.array([0.02, 0.05, 0.1, 0.15, 0.2, 0.3, 0.4, 0.5, 0.6, 0.7, 0.8, 0.9])
_MARKS = frozenset(".,;:!?)")
#: Marks that form a pre-token of their own behind a letter or digit, however many; no part of a special token.
_TAIL = '!"#$%&)*,-.:;?]}'
_F = np.float32
_CAUSAL = np.tril(np.ones((WINDOW, WINDOW), _F))
_SCALE = _F(WIDTH**-0.5)
_SHAPES = {"qkv": (STATES, 3 * WIDTH), "o": (WIDTH, STATES), "pq": (WINDOW, WIDTH), "pk": (WINDOW, WIDTH), "b": (STATES,), "s": (1,)}


def initial_weights(seed: int = 5) -> dict[str, np.ndarray]:
    """Attention that does not yet say anything: the last subword's states alone decide."""
    rng = np.random.default_rng(seed)
    w = {n: rng.normal(0, 0.3, s).astype(_F) for n, s in _SHAPES.items()}
    return w | {"o": w["o"] * 0, "b": w["b"] * 0, "s": np.ones(1, _F)}


def flatten(w: dict[str, np.ndarray]) -> np.ndarray:
    return np.concatenate([w[n].ravel() for n in _SHAPES]).astype(np.float64)


def unflatten(x: np.ndarray) -> dict[str, np.ndarray]:
    out, at = {}, 0
    for n, s in _SHAPES.items():
        size = int(np.prod(s))
        out[n] = x[at : at + size].reshape(s).astype(_F)
        at += size
    return out


def window_starts(lengths: np.ndarray, stride: int = STRIDE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For sequences that lie end to end: each window's first position, how many of its places lie in its
    sequence, and how many of these the window before has scored."""
    n = np.where(lengths > 0, 1 + np.maximum(0, -(-(lengths - WINDOW) // stride)), 0)
    seq = np.repeat(np.arange(len(lengths)), n)
    start = (np.arange(len(seq)) - np.repeat(np.cumsum(n) - n, n)) * stride
    base = np.cumsum(lengths) - lengths
    return base[seq] + start, np.minimum(lengths[seq] - start, WINDOW), np.where(start == 0, 0, WINDOW - stride)


def windows(lengths: np.ndarray, stride: int = STRIDE) -> tuple[np.ndarray, np.ndarray]:
    """For sequences that lie end to end: the position at each place of each window (-1: none) and
    whether the window scores it. Every position is scored once, in the order of windows and places."""
    first, inside, old = (x[:, None] for x in window_starts(lengths, stride))
    place = np.arange(WINDOW)
    return np.where(place < inside, first + place, -1), (place >= old) & (place < inside)


def add_rows(to: np.ndarray, at: np.ndarray, rows: np.ndarray) -> None:
    """to[at] += rows, with repeated places added up."""
    if len(at):
        if (at[1:] < at[:-1]).any():
            order = np.argsort(at, kind="stable")
            at, rows = at[order], rows[order]
        first = np.flatnonzero(np.r_[True, at[1:] != at[:-1]])
        to[at[first]] += np.add.reduceat(rows, first, axis=0)


def turned(m: np.ndarray, room: np.ndarray) -> np.ndarray:
    """Each window's matrix with rows and columns changed over, written out: products with it are faster."""
    out = room[: len(m)]
    np.copyto(out, m.transpose(0, 2, 1))
    return out


def in_parts(m: np.ndarray) -> np.ndarray:
    """The rows (all places of some windows) in as many parts as a window has places: long narrow matrices are
    multiplied faster so."""
    return m.reshape(WINDOW, -1, m.shape[-1])


def product(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """a.T @ b, in parts."""
    return np.matmul(in_parts(a).transpose(0, 2, 1), in_parts(b)).sum(0)


class States:
    """Each subword's states and each state's next subwords, for the subwords seen in training; row 0
    stands for all others. ``row_of`` leads from ids to rows."""

    def __init__(self, row_of: np.ndarray, of_id: np.ndarray, emits: np.ndarray):
        self.row_of, self.of_id, self.emits = row_of, of_id, emits

    @staticmethod
    def from_counts(row_of: np.ndarray, before: np.ndarray, after: np.ndarray) -> "States":
        """From expected counts (rows, states) of a pair's first and second subword. A hundredth of each
        state goes by the subwords' overall shares and a thousandth is spread over all ids, so that
        every state's probabilities add up to one."""
        size, tiny = len(row_of), 1e-9
        every = after.sum(0) + tiny
        of_id = (before + 0.5 * every / every.sum()) / (before.sum(1, keepdims=True) + 0.5)
        seen = after[1:] + tiny
        overall = seen.sum(1, keepdims=True)
        emits = np.full(after.shape, 0.001 / size)
        emits[1:] += 0.989 * seen / seen.sum(0) + 0.01 * overall / overall.sum()
        return States(row_of, of_id.astype(_F), emits.astype(_F))

    @staticmethod
    def initial(row_of: np.ndarray, rows: int, seed: int = 5) -> "States":
        rng = np.random.default_rng(seed)
        of_id = rng.random((rows, STATES)) + 0.1
        return States(row_of, (of_id / of_id.sum(1, keepdims=True)).astype(_F), (rng.random((rows, STATES)) / rows).astype(_F))


class Model:
    """States and attention weights, with tables precomputed for fast scoring."""

    def __init__(self, states: States, weights: dict[str, np.ndarray]):
        self.states, self.w = states, weights
        self.log_of_id = np.log(states.of_id + _F(1e-4))
        self.most_of_id, self.most_log = float(states.of_id.sum(1).max()), float(np.abs(self.log_of_id).max())
        self.ones = np.ones(STATES, _F)
        self.minus = np.append(np.full(WIDTH, -1, _F), _F(0))
        self.room: dict[str, np.ndarray] | None = None

    def prepare(self) -> "Model":
        """Tables of all that depends on a subword alone (query, key, value and a 1; gate) or on a place."""
        self.by_id, self.by_place = self._projections(self.states.of_id)[:2]
        self.gate, self.from_out = (self.w["s"] * self.log_of_id).astype(_F), self._from_out()
        self.clip_a, self.clip_z = self._clips(np.abs(self.by_id).max(0), self.by_place, self.from_out, np.abs(self.gate).max())
        return self

    @staticmethod
    def _clips(most: np.ndarray, place: np.ndarray, from_out: np.ndarray, gate: float) -> tuple[bool, bool]:
        """Whether the exponents of the attention and of the states can reach their bounds at all, by the
        most that each column and the gate can be; outcomes are means of values."""
        most = most + np.abs(place).max(0)
        a, z = float(most[:WIDTH] @ most[WIDTH : 2 * WIDTH]), float((most[2 * WIDTH :] @ np.abs(from_out)).max() + gate)
        return not a < 29, not z < 39

    def _projections(self, e: np.ndarray, room: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Query, key and value of each row of ``e``, what a place adds to them, and their weights; places add a
        last column of ones, which sums up the rows of the attention."""
        w, d = self.w, WIDTH
        qkv = np.concatenate([w["qkv"][:, :d] * _SCALE, w["qkv"][:, d:]], axis=1)
        h = np.empty((len(e), 3 * d + 1), _F) if room is None else room
        np.matmul(e, qkv, out=h[:, : 3 * d])
        h[:, 3 * d] = 0
        place = np.concatenate([w["pq"] * _SCALE, w["pk"], np.zeros((WINDOW, d), _F), np.ones((WINDOW, 1), _F)], axis=1)
        return h, place, qkv

    def log10(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """log10 probability of the subword y (as a row) after x, at each place of the windows."""
        d, n, shape = WIDTH, x.size, (*x.shape, -1)
        room, places = self._room(n), x.ravel()
        h = np.take(self.by_id, places, axis=0, out=room["h"][:n], mode="clip").reshape(shape)
        h += self.by_place
        a = np.matmul(h[..., :d], turned(h[..., d : 2 * d], room["turned_k"]), out=room["a"][: len(x)])
        if self.clip_a:
            np.clip(a, -30, 30, out=a)
        np.exp(a, out=a)
        a *= _CAUSAL
        out = np.matmul(a, h[..., 2 * d :], out=room["out"][:n].reshape(shape))
        out /= np.ascontiguousarray(out[..., d:])
        z = np.matmul(out.reshape(n, -1), self.from_out, out=room["z"][:n])
        z += np.take(self.gate, places, axis=0, out=room["r"][:n], mode="clip")
        if self.clip_z:
            np.clip(z, -40, 40, out=z)
        np.exp(z, out=z)
        r = np.take(self.states.emits, y.ravel(), axis=0, out=room["r"][:n], mode="clip")
        r *= z
        found = np.log((r @ self.ones) / (z @ self.ones))
        found *= _F(1 / np.log(10))
        return found.reshape(x.shape)

    def gradient(self, x: np.ndarray, y: np.ndarray, live: np.ndarray) -> tuple[dict[str, np.ndarray], float]:
        """Gradient of the mean -ln p over the live places, and that mean."""
        w, d, shape, n = self.w, WIDTH, (*x.shape, -1), x.size
        room = self._room(n)
        places = x.ravel()
        e = np.take(self.states.of_id, places, axis=0, out=room["e"][:n], mode="clip")
        log_e = np.take(self.log_of_id, places, axis=0, out=room["log_e"][:n], mode="clip")
        h, place, qkv = self._projections(e, room["h"][:n])
        from_out = self._from_out()
        most = np.append(self.most_of_id * np.abs(qkv).max(0), 0)  # a subword's states add up to one
        clip_a, clip_z = self._clips(most, place, from_out, abs(float(w["s"][0])) * self.most_log)
        h = h.reshape(shape)
        h += place
        q, k, v1 = h[..., :d], h[..., d : 2 * d], h[..., 2 * d :]
        a = np.matmul(q, turned(k, room["turned_k"]), out=room["a"][: len(x)])
        if clip_a:
            np.clip(a, -30, 30, out=a)
        np.exp(a, out=a)
        a *= _CAUSAL
        out = np.matmul(a, v1, out=room["out"][:n].reshape(shape))
        total_a = np.ascontiguousarray(out[..., d:])
        out /= total_a
        flat_out, z = out.reshape(n, -1), room["z"][:n]
        np.matmul(in_parts(flat_out), from_out, out=in_parts(z))
        z += np.multiply(log_e, w["s"], out=room["r"][:n])
        if clip_z:
            np.clip(z, -40, 40, out=z)
        np.exp(z, out=z)
        r = np.take(self.states.emits, y.ravel(), axis=0, out=room["r"][:n], mode="clip")
        r *= z
        total, hit = z @ self.ones, r @ self.ones
        each = live.ravel() * _F(1 / max(1, int(live.sum())))
        loss = float(np.vdot(np.log(total / hit), each))
        z *= (each / total)[:, None]
        r *= (each / hit)[:, None]
        z -= r
        by_out = product(flat_out, z)
        grad = {"o": by_out[:d], "b": by_out[d], "s": np.array([np.vdot(z, log_e)], _F)}
        flat_d = room["d_out"][:n]
        np.matmul(in_parts(z), np.ascontiguousarray(from_out.T), out=in_parts(flat_d))
        d_out = flat_d.reshape(shape)
        d_out /= total_a
        flat_d[:, d] = np.multiply(flat_d, flat_out, out=room["d_total"][:n]) @ self.minus  # meets the ones of v1
        d_s = np.matmul(d_out, turned(v1, room["turned_v"]), out=room["d_s"][: len(x)])
        d_s *= a
        d_h = room["d_h"][:n].reshape(shape)
        np.matmul(d_s, k, out=d_h[..., :d])
        np.matmul(d_s.transpose(0, 2, 1), q, out=d_h[..., d : 2 * d])
        np.matmul(a.transpose(0, 2, 1), d_out[..., :d], out=d_h[..., 2 * d :])
        by_place = d_h.sum(0)
        grad |= {"qkv": product(d_h.reshape(n, -1), e).T, "pq": by_place[:, :d] * _SCALE, "pk": by_place[:, d : 2 * d]}
        grad["qkv"][:, :d] *= _SCALE
        return grad, loss

    def _from_out(self) -> np.ndarray:
        """What the attention's outcome and the 1 behind it add to the states' weights."""
        return np.concatenate([self.w["o"], self.w["b"][None]])

    def _room(self, n: int) -> dict[str, np.ndarray]:
        """Arrays that every batch uses anew, for ``n`` places: fresh ones cost the system a page fault for each page."""
        if self.room is None or len(self.room["z"]) < n:
            rows = {"h": 3 * WIDTH + 1, "out": WIDTH + 1, "z": STATES, "r": STATES, "e": STATES, "log_e": STATES, "d_out": WIDTH + 1, "d_total": WIDTH + 1, "d_h": 3 * WIDTH}
            self.room = {name: np.empty((n, width), _F) for name, width in rows.items()}
            columns = {"a": WINDOW, "d_s": WINDOW, "turned_k": WIDTH, "turned_v": WIDTH + 1}
            self.room |= {name: np.empty((n // WINDOW, width, WINDOW), _F) for name, width in columns.items()}
        return self.room


class Adam:
    """Steps of a size that falls with the root of their number."""

    def __init__(self, weights: dict[str, np.ndarray], rate: float = RATE):
        self.names, self.rate, self.t = list(weights), rate, 0
        self.w = np.concatenate([x.ravel() for x in weights.values()])
        at = 0
        for n, x in weights.items():  # from now on these are parts of one vector
            weights[n] = self.w[at : at + x.size].reshape(x.shape)
            at += x.size
        self.m, self.v = np.zeros_like(self.w), np.zeros_like(self.w)

    def step(self, grad: dict[str, np.ndarray]) -> None:
        self.t += 1
        rate = self.rate * min(1.0, (1000 / self.t) ** 0.5)
        g, m, v = np.concatenate([grad[n].ravel() for n in self.names]), self.m, self.v
        m += 0.1 * (g - m)
        v += 0.01 * (g * g - v)
        self.w -= _F(rate / (1 - 0.9**self.t)) * m / (np.sqrt(v / _F(1 - 0.99**self.t)) + _F(1e-6))


def cut_words(texts: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """A-Z lower-cased words, cut at ASCII white space, end to end, and words per text."""
    lists = pc.ascii_split_whitespace(pc.ascii_lower(pc.fill_null(texts, "")))
    flat, size = lists.flatten(), pc.list_value_length(lists).to_numpy().astype(np.int64)
    real = pc.greater(pc.binary_length(flat), 0)
    n = np.add.reduceat(real.to_numpy(zero_copy_only=False).astype(np.int64), np.cumsum(size) - size) if len(size) else size
    return flat.filter(real), n


def split_words(texts: pa.Array) -> tuple[pa.Array, np.ndarray, np.ndarray]:
    """The distinct words of ``cut_words``, each word's number among them, and words per text."""
    flat, n = cut_words(texts)
    coded = flat.dictionary_encode()
    return coded.dictionary, coded.indices.to_numpy().astype(np.int64), n


class Subwords:
    """A worker's words as subword ids: the ids of a space and the word. Each distinct word of a slice is
    looked up once."""

    def __init__(self, path: str):
        self.encoder = encoder(path)
        self.merge = self.encoder.merge
        self.end = self.encoder.library.get_vocab_size()
        self.ids_of = Known(self._ids, 400_000)
        self.written = Known(lambda letter: letter.encode().decode("latin-1").translate(_BYTE_CHARS))
        self.marks = {mark: self.encoder.packed(mark) for mark in _MARKS}
        self.tails = Known(self.encoder.packed)

    def _ids(self, word: str) -> bytes:
        if word.isascii() and word.isalpha():  # letters alone are one pre-token
            return array("i", [x.id for x in self.merge(_SPACE + word)]).tobytes()
        if word.isalpha() and is_plain(word):
            return array("i", [x.id for x in self.merge(_SPACE + "".join(map(self.written.__getitem__, word)))]).tobytes()
        stem, mark = word[:-1], self.marks.get(word[-1])
        if mark is not None and stem.isalpha() and (stem.isascii() or is_plain(stem)):  # a mark behind letters is a pre-token of its own
            return self.ids_of[stem] + mark
        return self.encoder.packed(" " + word)

    def codes(self, words: pa.Array) -> list[bytes]:
        """The packed ids of each word. Marks behind a letter or digit are looked up apart, so that a word with
        any marks, or none, is merged and kept once."""
        stems, cut = stems_of(words)
        codes = [*map(self.ids_of.__getitem__, strings(stems))]
        at = np.flatnonzero(cut)
        for i, word in zip(at.tolist(), strings(words.take(pa.array(at)))):
            codes[i] += self.tails[word[len(word.rstrip(_TAIL)) :]]
        return codes

    def sequences(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Of texts end to end, each followed by an end: subword ids, ids per token (word or end), and
        tokens per text."""
        words, index, n = split_words(texts)
        codes = [*self.codes(words), np.array([self.end], dtype="<i4").tobytes()]
        size = np.fromiter(map(len, codes), dtype=np.int64, count=len(codes)) // 4
        packed = np.frombuffer(b"".join(codes), dtype="<i4")
        number = with_ends(index, n, len(words))
        per_token = size[number]
        first = (np.cumsum(size) - size)[number] - (np.cumsum(per_token) - per_token)
        total = int(per_token.sum())
        kind = np.int32 if max(total, len(packed)) < 1 << 31 else np.int64
        at = np.repeat(first.astype(kind), per_token)
        at += np.arange(total, dtype=kind)
        return np.take(packed, at), per_token, n + 1


def _stem_ends() -> np.ndarray:
    """Whether a text with these last two bytes ends in an ASCII letter or digit or in a plain letter of two bytes
    (from U+00C0 on)."""
    ends = np.zeros((256, 256), bool)
    ends[:, [c for c in range(128) if chr(c).isalnum()]] = True
    for c in range(0xC0, 0x180):
        if chr(c).isalpha() and is_plain(chr(c)):
            ends[tuple(chr(c).encode())] = True
    return ends


_STEM_ENDS = _stem_ends()


def stems_of(words: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """The words without the marks at their ends, and which have lost some; a word that would not end in a letter
    or digit then stays as it is."""
    stems = pc.ascii_rtrim(words, characters=_TAIL)
    size = pc.binary_length(stems).to_numpy()
    cut = (size > 0) & (size < pc.binary_length(words).to_numpy())
    if not cut.any():
        return words, cut
    data = np.frombuffer(stems.buffers()[2], dtype=np.uint8)
    ends = np.frombuffer(stems.buffers()[1], dtype=np.int32)[stems.offset + 1 :][: len(stems)]
    at = ends[cut] - 1  # the byte before the first is of no matter: a text of one byte is ASCII
    cut[cut] = _STEM_ENDS[data[at - 1], data[at]]
    return pc.if_else(pa.array(cut), stems, words), cut


def strings(words: pa.Array) -> list[str]:
    """As to_pylist gives them, without an Arrow scalar made for each."""
    return words.to_numpy(zero_copy_only=False).tolist()


def with_ends(index: np.ndarray, n: np.ndarray, end: int) -> np.ndarray:
    """The words' numbers with that of the end, ``end``, after each text of ``n`` words."""
    out = np.full(len(index) + len(n), end, dtype=np.int64)
    is_word = np.ones(len(out), bool)
    is_word[np.cumsum(n + 1) - 1] = False
    out[is_word] = index
    return out


_tools: dict[str, Subwords] = {}


def subwords(path: str) -> Subwords:
    """The worker's tool for a vocabulary, kept for its next tasks."""
    if path not in _tools:
        _tools[path] = Subwords(path)
    return _tools[path]


def id_type(size: int) -> str:
    return "<u2" if size <= 1 << 16 else "<u4"


def narrow(column: pa.Array, kind: str) -> tuple[np.ndarray, np.ndarray]:
    """The numbers of a column of packed bytes end to end, as they were packed, and how many each row has."""
    each = np.dtype(kind).itemsize
    return np.frombuffer(b"".join(column.to_pylist()), dtype=kind), pc.binary_length(column).to_numpy().astype(np.int64) // each


def unpacked(column: pa.Array, kind: str) -> tuple[np.ndarray, np.ndarray]:
    """``narrow`` as 64-bit numbers."""
    x, n = narrow(column, kind)
    return x.astype(np.int64), n


def released(made: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """``made``; then what Arrow holds for nothing goes back to the system, as the worker lives on for other tasks."""
    yield from made
    pa.default_memory_pool().release_unused()


def slices(batch: pa.RecordBatch, column: int, most: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """The batch in slices of about ``most`` bytes of text (a longer text is a slice of its own)."""
    size = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy().astype(np.int64)
    part = np.cumsum(size) // most
    cuts = [0, *(np.flatnonzero(part[1:] != part[:-1]) + 1).tolist(), len(batch)]
    for a, b in zip(cuts, cuts[1:]):
        if b > a:
            yield batch.slice(a, b - a)


def before(ids: np.ndarray, lengths: np.ndarray, end: int) -> np.ndarray:
    """The id before each id of its text; an end before the first."""
    x = np.empty_like(ids)
    x[1:] = ids[:-1]
    x[(np.cumsum(lengths) - lengths)[lengths > 0]] = end
    return x


def _batches(row_of: np.ndarray, ids: np.ndarray, lengths: np.ndarray, end: int, size: int, stride: int = STRIDE):
    """(x rows, y rows, live) for up to ``size`` windows at a time. The live places are all positions in order; places
    behind a sequence's end count for nothing: whatever comes next stands there."""
    y = np.zeros(len(ids) + WINDOW, dtype=np.int32)
    rows, some = row_of.astype(np.int32), 1 << 18  # numpy makes 64-bit copies of the ids it is given
    for i in range(0, len(ids), some):
        part = ids[i : i + some]
        np.take(rows, part, out=y[i : i + len(part)], mode="clip")
    x = before(y, lengths, row_of[end])
    first, inside, old = window_starts(lengths, stride)
    x, y = (np.lib.stride_tricks.sliding_window_view(rows, WINDOW) for rows in (x, y))
    place = np.arange(WINDOW)
    for i in range(0, len(first), size):
        at = first[i : i + size]
        yield x[at], y[at], (place >= old[i : i + size, None]) & (place < inside[i : i + size, None])


def places_in(head: pa.Array, words: pa.Array) -> np.ndarray:
    """Each word's place in ``head``, -1 if it is not there. The shorter of both is what is looked up in: a table of the
    head, made anew for a few words, costs more than they do."""
    if len(words) >= 2 * len(head):
        return pc.fill_null(pc.index_in(words, value_set=head), -1).to_numpy()
    coded = words.dictionary_encode()
    at = pc.fill_null(pc.index_in(head, value_set=coded.dictionary), -1).to_numpy()
    here = np.flatnonzero(at >= 0)
    place = np.full(len(coded.dictionary), -1, dtype=np.int32)
    place[at[here]] = here
    return place[coded.indices.to_numpy()]


def log10(x: np.ndarray) -> np.ndarray:
    """By the natural logarithm, which numpy takes of several numbers at once."""
    return np.log(np.maximum(x, 1e-300)) * (1 / np.log(10))


def log_probabilities(model: Model, ids: np.ndarray, lengths: np.ndarray, end: int) -> np.ndarray:
    """log10 probability of every id of the sequences, end to end."""
    out, done = np.empty(len(ids), _F), 0
    for x, y, live in _batches(model.states.row_of, ids, lengths, end, SCORE_BATCH):
        found = model.log10(x, y)[live]
        out[done : done + len(found)] = found
        done += len(found)
    return out


def encoded(texts: DataFrame, path: str) -> DataFrame:
    """``texts`` (text and other columns) with ``ids`` (the subword ids of the text and its end, packed) and
    ``sizes`` (ids per token, one byte each; a token of more than 254 ids is 255 and so often again as
    fills it, then the rest)."""
    full = StructType.fromDDL("ids binary, sizes binary")
    schema = StructType([*texts.schema.fields, *full.fields])
    arrow = to_arrow_schema(schema)
    at = texts.columns.index("text")

    def run(batches):
        tool = subwords(path)
        kind = id_type(tool.end + 1)
        for b in (s for whole in batches for s in slices(whole, at, SLICE_BYTES // 2)):
            ids, per_token, tokens = tool.sequences(b.column(at))
            last = np.cumsum(np.add.reduceat(per_token, np.cumsum(tokens) - tokens))
            parts = np.split(ids.astype(kind), last[:-1])
            sizes = [long_bytes(x) for x in np.split(per_token, np.cumsum(tokens)[:-1])]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array([x.tobytes() for x in parts], pa.binary()), pa.array(sizes, pa.binary())], schema=arrow)

    return texts.mapInArrow(lambda batches: released(run(batches)), schema)


def long_bytes(x: np.ndarray) -> bytes:
    if not len(x) or x.max() < 255:
        return x.astype(np.uint8).tobytes()
    parts = x // 255 + 1
    out = np.full(int(parts.sum()), 255, dtype=np.uint8)
    out[np.cumsum(parts) - 1] = x % 255
    return out.tobytes()


def from_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The numbers that ``long_bytes`` wrote, end to end, and how many each row has."""
    x, n = unpacked(column, "u1")
    whole = x < 255
    if not whole.all():
        places = np.flatnonzero(whole)
        total = np.cumsum(x)[places]
        n = np.add.reduceat(whole.astype(np.int64), np.cumsum(n) - n)
        x = np.diff(total, prepend=0)
    return x, n


def count_words(texts: DataFrame) -> DataFrame:
    """(word, c) over all texts (text); distinct words of a slice are counted in numpy, all in Spark."""
    arrow = pa.schema([("word", pa.string()), ("c", pa.int64())])

    def run(batches):
        for b in (s for whole in batches for s in slices(whole, 0)):
            words, index, _ = split_words(b.column(0))
            yield pa.RecordBatch.from_arrays([words, pa.array(np.bincount(index, minlength=len(words)).astype(np.int64))], schema=arrow)

    return texts.select("text").mapInArrow(lambda batches: released(run(batches)), "word string, c long").groupBy("word").agg(F.sum("c").alias("c"))


def count_pairs(texts: DataFrame, size: int) -> DataFrame:
    """(pair, n, c): how often two subwords are neighbours (first id * ``size`` + second id) in texts (ids,
    tuning) that are not for tuning, and in all. The subword before a text is an end."""
    schema = "pair long, n long, c long"
    arrow = to_arrow_schema(StructType.fromDDL(schema))
    kind = id_type(size)

    def run(batches):
        held: list = []

        def merged():
            code, n, c = (np.concatenate(x) for x in zip(*held))
            code, at = np.unique(code, return_inverse=True)
            return code, np.bincount(at, weights=n).astype(np.int64), np.bincount(at, weights=c).astype(np.int64)

        for b in (s for whole in batches for s in slices(whole, 0, SLICE_BYTES // 4)):
            tuning = b.column(1).to_numpy(zero_copy_only=False)
            for t in (False, True):
                ids, lengths = unpacked(b.column(0).filter(pa.array(tuning == t)), kind)
                code, c = np.unique(before(ids, lengths, size - 1) * size + ids, return_counts=True)
                held.append((code, c * (not t), c))
            if sum(len(x[0]) for x in held) > 4_000_000:
                held = [merged()]
                if len(held[0][0]) > 2_000_000:
                    yield pa.RecordBatch.from_arrays([*map(pa.array, held.pop())], schema=arrow)
        if held:
            yield pa.RecordBatch.from_arrays([*map(pa.array, merged())], schema=arrow)

    return texts.select("ids", "tuning").mapInArrow(run, schema).groupBy("pair").agg(F.sum("n").alias("n"), F.sum("c").alias("c"))


def frequent_words(counts: DataFrame) -> tuple[pa.Array, np.ndarray]:
    """The words of at most HEAD_BYTES bytes with a count over the least threshold that leaves at most
    HEAD_WORDS of them, and their counts."""
    short = counts.where(F.octet_length("word") <= HEAD_BYTES)
    step = F.floor(F.log2("c") * 8)  # counts in steps of a ninth: a few hundred at most
    by = sorted(((r[0], r[1]) for r in short.groupBy(step.alias("c")).count().collect()), reverse=True)
    least, held = 1 << 62, 0
    for c, n in by:
        if held + n > HEAD_WORDS:
            break
        least, held = c, held + n
    top = short.where(step >= least).select("word", "c").toArrow().combine_chunks()
    if not top.num_rows:
        return pa.array([], pa.string()), np.zeros(0)
    return top.column(0).chunk(0), top.column(1).to_numpy().astype(np.float64)


def summed(made: DataFrame, tasks: int) -> np.ndarray | None:
    """The sum of vectors of one length (column ``v``, doubles as bytes), one from each of ``tasks`` tasks at
    most; added up in tasks, 16 at a time, until few are left for the driver."""

    def add(batches):
        total = None
        for b in batches:
            for v in b.column(0).to_pylist():
                x = np.frombuffer(v, dtype=np.float64)
                total = x.copy() if total is None else total + x
        if total is not None:
            yield pa.RecordBatch.from_arrays([pa.array([total.tobytes()], pa.binary())], names=["v"])

    while tasks > 16:
        tasks = -(-tasks // 16)
        made = made.repartition(tasks).mapInArrow(add, "v binary")
    parts = [np.frombuffer(r[0], dtype=np.float64) for r in made.collect()]
    return np.sum(parts, axis=0) if parts else None


def fit_states(spark: SparkSession, pairs: DataFrame, size: int) -> Iterator[States]:
    """States after expectation-maximisation over pairs (pair, n: count without tuning texts, c: with them):
    first on n, then, starting from there, on c. What a round sends back depends on the vocabulary alone."""
    ids = pairs.select(F.explode(F.array(F.floor(F.col("pair") / size), F.col("pair") % size)).alias("id")).distinct()
    seen = np.array(sorted(r[0] for r in ids.collect()), dtype=np.int64)  # at most the vocabulary
    row_of = np.zeros(size, dtype=np.int64)
    row_of[seen] = np.arange(1, len(seen) + 1)
    states, rows = States.initial(row_of, len(seen) + 1), len(seen) + 1
    tasks = max(1, -(-pairs.count() // PAIRS_PER_TASK))
    dealt = pairs.select("pair", "n", "c").repartition(tasks).sortWithinPartitions("pair").persist()  # first subwords in order
    for i in range(EM_ROUNDS + LAST_ROUNDS):
        if i == EM_ROUNDS:
            yield states
        shared = spark.sparkContext.broadcast((row_of, states.of_id, states.emits))
        column = 1 if i < EM_ROUNDS else 2

        def run(batches):
            row_of, of_id, emits = shared.value
            first, second = np.zeros((rows, STATES)), np.zeros((rows, STATES))
            for b in (whole.slice(i, 100_000) for whole in batches for i in range(0, len(whole), 100_000)):
                code, n = b.column(0).to_numpy(), b.column(column).to_numpy()
                x, y = row_of[code // size], row_of[code % size]
                r = of_id[x] * emits[y]
                r *= (n / r.sum(1))[:, None].astype(_F)
                add_rows(first, x, r)
                add_rows(second, y, r)
            yield pa.RecordBatch.from_arrays([pa.array([np.stack([first, second]).tobytes()], pa.binary())], names=["v"])

        found = summed(dealt.mapInArrow(run, "v binary"), tasks)
        if found is not None:
            states = States.from_counts(row_of, *found.reshape(2, rows, STATES))
        shared.destroy()
    dealt.unpersist()
    yield states


def fit_attention(spark: SparkSession, texts: DataFrame, states: States, weights: dict[str, np.ndarray], least: int = LEAST_STEPS) -> tuple[dict[str, np.ndarray], float]:
    """Attention weights after gradient steps over all ``texts`` (ids) in every partition, averaged by subwords, and how
    many these were. A partition's first slice is passed until it has made ``least`` steps, later ones once."""
    shared = spark.sparkContext.broadcast((states, weights))

    def run(batches):
        states, weights = shared.value
        size, done = len(states.row_of), 0
        model = Model(states, {n: x.copy() for n, x in weights.items()})
        adam = Adam(model.w)
        for b in (s for whole in batches for s in slices(whole, 0)):
            ids, lengths = narrow(b.column(0), id_type(size))
            steps = -(-int((-(-lengths // WINDOW)).sum()) // TRAIN_BATCH)
            for _ in range(max(1, -(-(least - adam.t) // max(1, steps)))):
                for x, y, live in _batches(states.row_of, ids, lengths, size - 1, TRAIN_BATCH, WINDOW):
                    adam.step(model.gradient(x, y, live)[0])
            done += len(ids)
        if done:
            yield pa.RecordBatch.from_arrays([pa.array([np.append(flatten(model.w) * done, done).tobytes()], pa.binary())], names=["v"])

    made = texts.select("ids").mapInArrow(run, "v binary")
    found = summed(made, made.rdd.getNumPartitions())
    shared.destroy()
    return (unflatten(found[:-1] / found[-1]), float(found[-1])) if found is not None else (weights, 0.0)


def train(spark: SparkSession, training: DataFrame, size: int, tune) -> tuple[Model, float]:
    """The model and its mixing rate, from training texts (ids, tuning). The model first learns from the texts
    that are not for tuning; ``tune`` finds the rate for it on the others; then it learns from these, too."""
    fitted = fit_states(spark, stage(spark, count_pairs(training, size), "pairs"), size)
    states = next(fitted)
    weights, done = fit_attention(spark, training.where("not tuning"), states, initial_weights())
    rate = tune(Model(states, weights))
    states = next(fitted)
    more, extra = fit_attention(spark, training.where("tuning"), states, weights, 0 if done else LEAST_STEPS)
    share = extra / max(1.0, done + extra)
    return Model(states, {n: ((1 - share) * weights[n] + share * more[n]).astype(_F) for n in weights}), rate


def score_texts(spark: SparkSession, docs: DataFrame, path: str, text: str = "text", fold: int = 2, folds: int = 7) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, mixing_rate of every row.

    Training texts are those whose crc32(doc_id as text) mod ``folds`` is not ``fold``; a null doc_id is in
    training. Null and empty texts are one end token. Repeated rows are counted and scored each.
    Words, neighbouring subwords and attention are learnt from all training texts; one in TUNING_SHARE of
    them (by hash) first tunes the mixing rate, each token's own count left out (DEFAULT_RATE if there is
    none). The counts of the HEAD_WORDS most frequent words of at most HEAD_BYTES bytes are broadcast;
    all other words are joined with their counts. Extra columns are ignored; an empty table gives no rows."""
    key = F.col("doc_id").cast("long")
    held = F.coalesce(F.crc32(key.cast("string").cast("binary")) % folds == fold, F.lit(False))
    tuning = F.pmod(F.xxhash64(F.lit(3), key, F.length(text)), F.lit(TUNING_SHARE)) == 0
    uid = F.monotonically_increasing_id().alias("uid")
    slim = docs.select(uid, key.alias("doc_id"), held.alias("held_out"), tuning.alias("tuning"), F.col(text).alias("text"))
    slim = stage(spark, encoded(slim, path), "encoded", "zstd", {"parquet.compression.codec.zstd.level": "1"})
    training = slim.where("not held_out")
    counts = stage_by(spark, count_words(training), "words", "word")
    total, distinct = counts.agg(F.coalesce(F.sum("c"), F.lit(0)), F.count(F.lit(1))).first()
    ends = training.count()
    n, v = int(total) + ends, int(distinct) + (ends > 0)
    words, head_counts = frequent_words(counts)
    size = encoder(path).library.get_vocab_size() + 1
    schema = "uid long, doc_id long, held_out boolean, n_tokens long, n_known long, base double, score array<double>, rest array<struct<word:string,lp:double>>"
    arrow = to_arrow_schema(StructType.fromDDL(schema))
    kinds = {f.name: f.type for f in arrow}
    floor = float(n + v + 1)

    def scored(shared, rates: np.ndarray, loo: bool):
        """A row per text with the sums over ends and frequent words, and the words that must be joined."""

        def run(batches):
            states, weights, head, head_counts = shared.value
            model = Model(states, weights).prepare()
            shares = np.append(head_counts, [ends, 0.0])  # places -2: the end, -1: to be joined
            shares = (shares + (0 if loo else 1)) / (floor - loo)
            log_shares = log10(shares)
            for b in (s for whole in batches for s in slices(whole, 3)):
                ids, lengths = narrow(b.column(4), id_type(size))
                per_token, tokens = from_bytes(b.column(5))
                lp = np.add.reduceat(log_probabilities(model, ids, lengths, size - 1), np.cumsum(per_token) - per_token, dtype=np.float64)
                flat, n = cut_words(b.column(3))
                found = places_in(head, flat)
                place = with_ends(found, n, -2)
                first = np.cumsum(tokens) - tokens
                here = place != -1
                share, own = shares[place], np.exp(lp * np.log(10))
                sums = lambda x: np.add.reduceat(np.where(here, x, 0.0), first)  # noqa: B023, E731
                score = np.stack([sums(log10(r * own + (1 - r) * share)) for r in rates], axis=1)
                known = np.add.reduceat(here & ((place >= 0) | (ends > 0)), first, dtype=np.int64)
                rest = pa.StructArray.from_arrays([flat.filter(pa.array(found == -1)), pa.array(lp[~here])], fields=list(kinds["rest"].value_type))
                cuts = np.concatenate([[0], np.cumsum(np.add.reduceat(~here, first, dtype=np.int64))])
                yield pa.RecordBatch.from_arrays(
                    [
                        b.column(0), b.column(1), b.column(2), pa.array(tokens), pa.array(known), pa.array(sums(log_shares[place])), pa.array(list(score), kinds["score"]),
                        pa.ListArray.from_arrays(pa.array(cuts.astype(np.int32)), rest, type=kinds["rest"]),
                    ],
                    schema=arrow,
                )

        return lambda batches: released(run(batches))

    def whole(made: DataFrame, rates: np.ndarray, loo: bool) -> DataFrame:
        """Both parts of each text summed."""
        share = (F.coalesce("c", F.lit(0)) + (0 if loo else 1)) / F.lit(floor - loo)
        p = F.pow(F.lit(10.0), F.col("lp"))
        mixed = F.array(*[F.log10(F.greatest(F.lit(float(r)) * p + F.lit(float(1 - r)) * share, F.lit(1e-300))) for r in rates])
        joined = made.select("uid", F.explode("rest").alias("r")).select("uid", "r.word", "r.lp").join(counts.hint("shuffle_hash"), "word", "left")
        tail = joined.select("uid", F.col("c").isNotNull().cast("long").alias("n_known"), F.log10(F.greatest(share, F.lit(1e-300))).alias("base"), mixed.alias("score"))
        both = made.select("uid", "doc_id", "held_out", "n_tokens", "n_known", "base", "score").unionByName(tail, allowMissingColumns=True)
        sums = [F.sum(F.get("score", F.lit(i))).alias(f"s{i}") for i in range(len(rates))]
        return both.groupBy("uid").agg(F.max("doc_id").alias("doc_id"), F.max("held_out").alias("held_out"), F.max("n_tokens").alias("n_tokens"), F.sum("n_known").alias("n_known"), F.sum("base").alias("base"), *sums)

    def over(frame: DataFrame, model: Model, rates: np.ndarray, loo: bool, name: str) -> DataFrame:
        shared = spark.sparkContext.broadcast((model.states, model.w, words, head_counts))
        made = frame.select("uid", "doc_id", "held_out", "text", "ids", "sizes").mapInArrow(scored(shared, rates, loo), schema)
        return whole(stage(spark, made, name), rates, loo)

    def tune(model: Model) -> float:
        tried = over(training.where("tuning"), model, GRID, True, "tuning").agg(*[F.sum(f"s{i}") for i in range(len(GRID))]).first()
        return DEFAULT_RATE if tried[0] is None else float(GRID[int(np.argmax(tried))])

    model, rate = train(spark, training, size, tune)
    done = over(slim, model, np.array([rate]), False, "scores")
    return done.select("doc_id", "held_out", "n_tokens", "n_known", F.lit(n).cast("long").alias("train_tokens"), F.col("base").alias("base_score"), F.col("s0").alias("score"), F.lit(rate).alias("mixing_rate"))
