"""Secrets in texts: fixed patterns, and a linear-chain conditional random field that adds what resembles them.

Tokens are runs of letters, digits and `_ + / . -`, or single other marks; a
line is a sequence. The field scores the tags outside, begin and inside from
each token's shape, the names and name endings around it, and figures of the
file, and is decoded by Viterbi. It learns from lines that the patterns tagged,
each also with its names masked, so that it knows a secret by its shape and
place where the name is new, and from variants of them with other names and
values. Spans that it tags and no pattern touches are added.
"""

from __future__ import annotations

import hashlib
import random
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .scratch import Scratch
from .words import RUN_BYTES, U64, batched, mix, release, sums_of, text_runs, word_hashes

#: Fixed: the base patterns with their kinds, in the order of kinds, the group whose length counts, and its least length.
PATTERNS = (
    ("assign", re.compile(r"""(?ai:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""), 2, 6),
    ("access", re.compile(r"AKIA[A-Z0-9]+"), 0, 20),
    ("hex", re.compile(r"[0-9a-f]{24,}"), 0, 24),
)
KINDS = ("assign", "access", "hex", "field")
OUT, BEGIN, INSIDE = 0, 1, 2
NEVER = -1e9
#: Texts that are looked through for lines to learn from, about; and segments learnt from, about, of each of three sorts:
#: with a secret, with a digit or a sign of assignment, with neither, and variants of lines with a secret (three times as many).
SAMPLE, SEGMENTS = 20_000, 600
#: Tokens of a segment: longer lines are learnt from in several segments.
SEGMENT_TOKENS = 40
#: Names that fewer segments have say nothing.
LEAST_NAMES = 3

_CLASS = np.full(256, 2, np.uint8)  # 0 white space, 1 part of a longer token, 2 a token of its own
_CLASS[[9, 10, 11, 12, 13, 32]] = 0
_CLASS[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256), *b"_+/.-"]] = 1
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
#: Sorts of bytes within a token: small, capital, digit, mark, other.
_SORT = np.full(256, 4, np.uint8)
_SORT[97:123], _SORT[65:91], _SORT[48:58] = 0, 1, 2
_SORT[[*b"_+/.-"]] = 3
_HEX = np.zeros(256, bool)
_HEX[[*range(48, 58), *range(97, 103)]] = True

NAMES, ENDS = 1 << 15, 1 << 12
#: The columns of `features` and their sizes; number 0 of each says nothing. Few and wide steps, so that new shapes meet known ones.
COLUMNS = {
    "any": 2, "length": 9, "digits": 3, "capitals": 2, "small": 2, "kind": 4, "turns": 5, "marks": 3,
    "name": NAMES, "before": NAMES, "before2": NAMES, "before3": NAMES, "after": NAMES,
    "front2": ENDS, "back2": ENDS, "front3": ENDS, "back3": ENDS,
    "file_digits": 9, "file_capitals": 9, "file_signs": 9, "file_lines": 9, "file_size": 9,
}
SIZES = tuple(COLUMNS.values())
BASES = np.concatenate(([0], np.cumsum(SIZES)[:-1]))
#: The first column that carries names, which are masked in the second copy of each segment, and the first after them.
NAME, FILE = 8, 17
#: The first number of a name that is a word; below are those of single marks.
WORDS = 257


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, end, number of the kind) of the pattern matches, in order."""
    out = []
    for kind, (_, pattern, group, least) in enumerate(PATTERNS):
        out += [(m.start(), m.end(), kind) for m in pattern.finditer(text) if m.end(group) - m.start(group) >= least]
    return sorted(out, key=lambda s: (s[0], s[2]))


def value_spans(text: str) -> list[tuple[int, int]]:
    """The secret parts of the matches: what stands behind the name and the sign of an assignment, and all of the others."""
    return sorted((m.start(group), m.end(group)) for _, pattern, group, least in PATTERNS for m in pattern.finditer(text) if m.end(group) - m.start(group) >= least)


def tokens(data: np.ndarray, offsets: np.ndarray):
    """(start, end, line number, text number) of every token of a run of texts."""
    kind = _CLASS[data]
    first = kind > 0
    first[1:] &= (kind[1:] != 1) | (kind[:-1] != 1)
    heads = offsets[:-1][offsets[:-1] < offsets[1:]]
    first[heads] = kind[heads] > 0
    starts = np.flatnonzero(first)
    last = kind > 0
    last[:-1] &= (kind[:-1] != 1) | (kind[1:] != 1) | first[1:]
    ends = np.flatnonzero(last) + 1
    breaks = np.flatnonzero(data == 10)
    text = np.searchsorted(offsets, starts, "right") - 1
    return starts, ends, np.searchsorted(breaks, starts) + text, text


def file_figures(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """(texts, 5) numbers from 1 to 8: shares of digits, capitals and signs, how many bytes a line has, and the size."""
    out = np.ones((len(offsets) - 1, 5), np.int32)
    full = np.flatnonzero(offsets[1:] > offsets[:-1])
    if not len(full):
        return out
    size = (offsets[1:] - offsets[:-1])[full]
    shares = [sums_of(m, offsets[full], offsets[full + 1]) / size for m in ((data >= 48) & (data <= 57), (data >= 65) & (data <= 90), _CLASS[data] == 2, data == 10)]
    steps = np.array([0.002, 0.005, 0.01, 0.02, 0.05, 0.1, 0.2])
    for i in range(3):
        out[full, i] = 1 + np.searchsorted(steps, shares[i])
    out[full, 3] = 1 + np.searchsorted(steps, shares[3])
    out[full, 4] = 1 + np.searchsorted([64, 256, 1024, 4096, 16384, 65536, 262144], size)
    return out


def own_codes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """(tokens, 11) numbers of each token by itself: the columns up to its name, and its front and back."""
    n = len(starts)
    out = np.zeros((n, NAME + 3), np.int32)
    step = 50_000
    for i in range(0, n, step):  # bytes of some tokens at a time
        s, e = starts[i : i + step], ends[i : i + step]
        lo = int(s[0])
        part = data[lo : int(e[-1])]
        s, e = s - lo, e - lo
        size, sort = e - s, _SORT[part]
        low, up, digit, mark, odd = (sums_of(sort == k, s, e) for k in range(5))
        turn = np.zeros(len(part), bool)
        turn[1:] = (sort[1:] != sort[:-1]) & (sort[1:] < 3) & (sort[:-1] < 3)
        turn[s] = False
        own = out[i : i + step]
        own[:, 0] = 1
        own[:, 1] = 1 + np.searchsorted([2, 4, 6, 8, 10, 12, 14], size, "right")
        own[:, 2] = np.where(digit * 5 > size * 4, 2, digit > 0)
        own[:, 3], own[:, 4] = up > 0, low > 0
        own[:, 5] = (sums_of(_HEX[part], s, e) == size) + 2 * (odd > 0)
        own[:, 6] = np.searchsorted([1, 2, 4, 6], sums_of(turn, s, e), "right")
        own[:, 7] = np.minimum(2, mark)
        lower = _LOWER[part]
        single = _CLASS[part[s]] == 2
        names = WORDS + ((word_hashes(lower, s, e) >> U64(20)).astype(np.int64) % (NAMES - WORDS))
        # what has a digit or is long is hardly ever seen again
        own[:, NAME] = np.where(single, 1 + part[s].astype(np.int64), np.where((digit > 0) | (size > 24), 0, names))
        word = ~single & (size >= 4)
        front, back = np.zeros(len(s), U64), np.zeros(len(s), U64)
        at = np.flatnonzero(word)
        for k in range(4):
            front[at] = front[at] << U64(8) | lower[s[at] + k]
            back[at] = back[at] << U64(8) | lower[e[at] - 4 + k]
        for column, value in ((NAME + 1, front), (NAME + 2, back)):
            own[at, column] = 1 + (mix(value[at] + U64(column)) % U64(ENDS - 1)).astype(np.int64)
    return out


def _moved(values: np.ndarray, line: np.ndarray, by: int) -> np.ndarray:
    """Numbers of the token `by` places before (after, if negative), 0 over the line's edge."""
    out = np.zeros(len(values), np.int32)
    a, b = (slice(None, -by), slice(by, None)) if by > 0 else (slice(-by, None), slice(None, by))
    if len(values) > abs(by):
        out[b] = np.where(line[a] == line[b], values[a], 0)
    return out


#: (column of `features`, column of `own_codes`, places before) of what is seen of the tokens around.
AROUND = (*((NAME + 1 + i, NAME, by) for i, by in enumerate((1, 2, 3, -1))), *((NAME + 5 + i, NAME + 1 + i % 2, 2 + i // 2) for i in range(4)))


def features(own: np.ndarray, line: np.ndarray, figures: np.ndarray) -> np.ndarray:
    """(tokens, columns) numbers; `figures` are those of each token's text."""
    out = np.zeros((len(own), len(SIZES)), np.int32)
    out[:, : NAME + 1] = own[:, : NAME + 1]
    for column, source, by in AROUND:
        out[:, column] = _moved(own[:, source], line, by)
    out[:, FILE:] = figures
    return out


def masked(found: np.ndarray) -> np.ndarray:
    """The features without the names of words; those of marks stay."""
    out = found.copy()
    words, ends = out[:, NAME : NAME + 5], out[:, NAME + 5 : FILE]
    words[words >= WORDS] = 0
    ends[:] = 0
    return out


class Field:
    """Weights of (feature, tag) and (tag, tag); `inside` may only follow `begin` or `inside`."""

    def __init__(self, weights: np.ndarray, moves: np.ndarray):
        self.weights, self.moves = weights.astype(np.float32), moves.astype(np.float32)
        self.weights[BASES] = 0  # what says nothing
        self.moves[OUT, INSIDE] = NEVER
        # all columns before the name have few numbers: the sums of their weights, in one table
        self.shapes = np.zeros((1, 3), np.float32)
        for i in range(NAME):
            self.shapes = (self.shapes[:, None] + self.weights[BASES[i] : BASES[i] + SIZES[i]][None]).reshape(-1, 3)
        self.bounds = self._bounds()

    def emissions(self, own: np.ndarray, line: np.ndarray, figures: np.ndarray, text: np.ndarray) -> np.ndarray:
        """(tokens, tags) sums of the weights of the tokens' features; `figures` are those of the texts."""
        w = self.weights
        of_file = sum(w[figures[:, i] + BASES[FILE + i]] for i in range(len(SIZES) - FILE))
        out = of_file[text]
        out += self.shapes[np.ravel_multi_index(own[:, :NAME].T, SIZES[:NAME])]
        out += w[own[:, NAME] + BASES[NAME]]
        for column, source, by in AROUND:
            out += w[_moved(own[:, source], line, by) + BASES[column]]
        return out

    def _bounds(self) -> tuple[dict[int, float], dict[int, float]]:
        """For each tag but `outside`: what moves can gain by it against `outside` at most, if the next tag isn't `inside`;
        and if it is, and `begin` stands there instead. None stands for a line's edge."""
        move = lambda a, b: 0.0 if a is None or b is None else float(self.moves[a, b])
        any_ = (None, OUT, BEGIN, INSIDE)
        plain, inner = {}, {}
        for y in (BEGIN, INSIDE):
            before = [p for p in any_ if y == BEGIN or p in (BEGIN, INSIDE)]
            plain[y] = max(move(p, y) + move(y, n) - move(p, OUT) - move(OUT, n) for p in before for n in (None, OUT, BEGIN))
            inner[y] = max(move(p, y) + move(y, INSIDE) + move(INSIDE, n) - move(p, OUT) - move(OUT, BEGIN) - move(BEGIN, n) for p in before for n in any_)
        return plain, inner

    def decode(self, scores: np.ndarray, line: np.ndarray) -> np.ndarray:
        """The best tags of every line.

        A token whose score of `outside` exceeds the others' by more than any change of moves around it could
        bring is outside on the best path. Between such tokens the parts of a line are decoded by themselves.
        """
        n = len(scores)
        tags = np.zeros(n, np.int8)
        if not n:
            return tags
        ahead = np.zeros(n, np.float32)
        ahead[:-1] = scores[1:, INSIDE] - scores[1:, BEGIN]
        open_ = np.zeros(n, bool)
        for y in (BEGIN, INSIDE):
            over = scores[:, OUT] - scores[:, y] - 1e-3
            open_ |= (over <= self.bounds[0][y]) | (over - ahead <= self.bounds[1][y])
        if not open_.any():
            return tags
        same = line[1:] == line[:-1]
        first, last = open_.copy(), open_.copy()
        first[1:] &= ~(open_[:-1] & same)
        last[:-1] &= ~(open_[1:] & same)
        first, last = np.flatnonzero(first), np.flatnonzero(last)
        # with the certain neighbours on both sides
        first = first - ((first > 0) & (line[first - 1] == line[first]))
        last = np.where((last + 1 < n) & (line[np.minimum(last + 1, n - 1)] == line[last]), last + 1, last)
        size = last - first + 1
        order = np.argsort(-size, kind="stable")
        first, size = first[order], size[order]
        best = scores[first].astype(np.float64)
        best[:, INSIDE] = NEVER
        backs, longest = [], int(size[0])
        for t in range(1, longest):
            k = int(np.searchsorted(-size, -t, "left"))  # parts longer than t
            step = best[:k, :, None] + self.moves[None]
            backs.append(step.argmax(axis=1).astype(np.int8))
            best[:k] = step.max(axis=1) + scores[first[:k] + t]
        tag = best.argmax(axis=1).astype(np.int8)
        for t in range(longest - 1, -1, -1):
            k = int(np.searchsorted(-size, -t, "left")) if t else len(first)
            tags[first[:k] + t] = tag[:k]
            if t:
                tag[:k] = backs[t - 1][np.arange(k), tag[:k]]
        return tags


def _least(loss, x: np.ndarray, steps: int, memory: int = 8) -> np.ndarray:
    """Where a smooth convex function is smallest, by its last gradients' curvature (L-BFGS) and halved steps."""
    value, grad = loss(x)
    past: list[tuple[np.ndarray, np.ndarray]] = []
    for _ in range(steps):
        go, kept = -grad, []
        for s, y in reversed(past):
            kept.append((s @ go) / (s @ y))
            go = go - kept[-1] * y
        go *= (past[-1][0] @ past[-1][1]) / (past[-1][1] @ past[-1][1]) if past else 1 / max(1e-12, np.abs(grad).max())
        for (s, y), a in zip(past, reversed(kept)):
            go = go + (a - (y @ go) / (s @ y)) * s
        slope, size = grad @ go, 1.0
        while (found := loss(x + size * go))[0] > value + 1e-4 * size * slope and size > 1e-6:
            size /= 2
        moved, turned = size * go, found[1] - grad
        if moved @ turned > 1e-12:
            past = [*past, (moved, turned)][-memory:]
        gain, x, (value, grad) = value - found[0], x + moved, found
        if gain < 1e-3 * value:
            break
    return x


def train(sequences: list[np.ndarray], tags: list[np.ndarray], *, steps: int = 80, prior: float = 0.03) -> Field:
    """Maximum likelihood by forward and backward sums over all sequences at once."""
    width, n = max(len(s) for s in sequences), len(sequences)
    l2 = prior / n
    found = np.zeros((n, width, len(SIZES)), np.int32)
    gold, live = np.zeros((n, width), np.int64), np.zeros((n, width), bool)
    for i, (s, y) in enumerate(zip(sequences, tags)):
        found[i, : len(s)], gold[i, : len(s)], live[i, : len(s)] = s + BASES, y, True
    total = int(sum(SIZES))
    seen_in = np.bincount(np.concatenate([np.unique(s + BASES) for s in sequences]), minlength=total)
    silent = np.zeros(total, bool)
    silent[BASES[NAME] : BASES[FILE]] = seen_in[BASES[NAME] : BASES[FILE]] < LEAST_NAMES
    silent[BASES] = True
    used, number = np.unique(found[live], return_inverse=True)
    number = number.reshape(-1, len(SIZES))
    speaks = ~silent[used][:, None]
    tag, pairs, last = gold[live], live[:, 1:], live.sum(axis=1) - 1
    seen, went = np.zeros((len(used), 3)), np.zeros((3, 3))
    for i in range(len(SIZES)):
        np.add.at(seen, (number[:, i], tag), 1)
    np.add.at(went, (gold[:, :-1][pairs], gold[:, 1:][pairs]), 1)
    may = np.ones((3, 3))
    may[OUT, INSIDE] = 0

    def loss(x: np.ndarray) -> tuple[float, np.ndarray]:
        w, moves = x[:-9].reshape(-1, 3), x[-9:].reshape(3, 3)
        scores, own = np.zeros((n, width, 3)), w[number[:, 0]]
        for i in range(1, len(SIZES)):
            own += w[number[:, i]]
        scores[live] = own
        top = scores.max(axis=2, keepdims=True)
        here = np.exp(scores - top)
        here[:, 0, INSIDE] = 0
        step = np.exp(moves) * may
        ahead, back, scale = np.zeros((width, n, 3)), np.ones((width, n, 3)), np.zeros((width, n))
        new = here[:, 0]
        for p in range(width):
            new = new if p == 0 else (ahead[p - 1] @ step) * here[:, p]
            scale[p] = new.sum(axis=1)
            ahead[p] = new / scale[p][:, None]
        for p in range(width - 2, -1, -1):
            new = (here[:, p + 1] * back[p + 1]) @ step.T
            back[p] = np.where((p < last)[:, None], new / new.sum(axis=1, keepdims=True), 1)
        chance = ahead * back
        chance = (chance / chance.sum(axis=2, keepdims=True)).transpose(1, 0, 2)[live]
        expected = np.stack([sum(np.bincount(number[:, i], chance[:, y], len(used)) for i in range(len(SIZES))) for y in range(3)], axis=1)
        left, right = ahead[:-1][pairs.T], (here.transpose(1, 0, 2)[1:] * back[1:])[pairs.T]
        crossed = step * ((left / ((left @ step) * right).sum(axis=1, keepdims=True)).T @ right)
        value = (np.log(scale.T[live]).sum() + top[live].sum() - scores[live][np.arange(len(tag)), tag].sum() - (went * moves).sum()) / n + l2 / 2 * (x @ x)
        gw, gm = (expected - seen) / n * speaks, (crossed - went) / n * may
        return float(value), np.concatenate((gw.reshape(-1), gm.reshape(-1))) + l2 * x

    x = _least(loss, np.zeros(3 * len(used) + 9), steps)
    full = np.zeros((total, 3))
    full[used] = x[:-9].reshape(-1, 3)
    return Field(full, x[-9:].reshape(3, 3))


def line_runs(column: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """(row, its first byte, bytes, offsets, figures) for runs of texts; a text much longer than a run comes in parts, cut between lines."""
    for at, data, offsets in text_runs(column, lower=False):
        figures = file_figures(data, offsets)
        rows = np.arange(at, at + len(offsets) - 1)
        if len(data) <= 4 * RUN_BYTES:
            yield rows, offsets[:-1] * 0, data, offsets, figures
            continue
        breaks, begin = np.append(np.flatnonzero(data == 10) + 1, len(data)), 0  # a run so long is one text
        while begin < len(data):
            end = int(breaks[min(len(breaks) - 1, np.searchsorted(breaks, begin + RUN_BYTES))])
            yield rows, np.array([begin]), data[begin:end], np.array([0, end - begin]), figures
            begin = end


def _byte_places(text: str, spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    if text.isascii():
        return spans
    upto = np.concatenate(([0], np.cumsum([len(text[a:b].encode()) for a, b in zip([0, *(x for s in spans for x in s)], (x for s in spans for x in s))])))
    return list(zip(upto[1::2].tolist(), upto[2::2].tolist()))


def _apart(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Spans in order, those that overlap as one."""
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a < out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


#: What values are made of in the variants learnt from, and how names are tied to values.
ALPHABETS = ("0123456789abcdef", "ABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789", "abcdefghijklmnopqrstuvwxyz0123456789", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_-")
TIES = ("{}={}", "{} = {}", "{}: {}", "{}:{}", '{} = "{}"', '{}: "{}"', "{}='{}'", '{}="{}"')


def variants(line: str, a: int, b: int) -> Iterator[tuple[str, list[tuple[int, int]]]]:
    """Lines like one that has a secret at [a, b), with other values behind other names, and some with harmless values.

    They say what the patterns' own matches cannot: that any random-looking value behind a name is a secret,
    a long one of several alphabets also by itself, and a word, a number or a date is none.
    """
    rng = random.Random(line)
    words = [w for w in re.findall(r"[^\W\d_]{2,}", line[:a] + line[b:])] or ["x"]
    front = line[:a].rstrip("\"' =:")
    front = front[: len(front) - len(front.split(" ")[-1])] if front != line[:a] else front
    back = line[b:].lstrip("\"'")

    def put(form: str, value: str, secret: bool):
        at = len(front) + form.index(value, form.index("\0") + 1 if "\0" in form else 0) - form.count("\0")
        return front + form.replace("\0", "") + back, [(at, at + len(value))] if secret else []

    def tied(value: str) -> str:
        return rng.choice(TIES).format(rng.choice(words) + "\0", value)

    def random_value(alphabet: str, length: int) -> str:
        while True:
            value = "".join(rng.choice(alphabet) for _ in range(length))
            if sum(x.isdigit() for x in value) >= 2 and any(x.isalpha() for x in value) and value[-1].isalnum():
                return value

    for alphabet in ALPHABETS:
        value = random_value(alphabet, rng.randint(10, 44))
        yield put(tied(value), value, True)
    value = random_value(ALPHABETS[rng.choice((1, 3))], rng.randint(18, 44))
    yield put(value, value, True)
    number = rng.choice((str(rng.randrange(10**6)), str(rng.randrange(10**16)), f"{rng.randint(1970, 2030)}-{rng.randint(1, 12):02d}-{rng.randint(1, 28):02d}", f"{rng.random():.4f}", f"v{rng.randrange(10)}.{rng.randrange(20)}"))
    for value in (rng.choice(words), number, "".join(rng.sample(words, min(2, len(words)))) + str(rng.randrange(100))):
        yield put(tied(value), value, False)
        yield put(value, value, False)


def segments(texts: pa.Array) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(sort, hash, features, tags) of the segments of some texts; sort 0 has a secret, 1 a digit or a sign of assignment,
    2 neither, 3 is a variant of a line with a secret."""
    raw = texts.to_pylist()
    places = [_apart(value_spans(t)) for t in raw]
    spans = [_byte_places(t, p) for t, p in zip(raw, places)]
    for rows, begins, data, offsets, figures in line_runs(texts):
        for _, *rest in _cut(data, offsets, figures, begins, [spans[r] for r in rows]):
            yield tuple(rest)
    made = [(row, *v) for row, (t, p) in enumerate(zip(raw, places)) for a, b in p for v in variants(*_near(t, a, b))]
    if made:
        figures = np.concatenate([file_figures(*x[1:]) for x in text_runs(texts, lower=False)])
        column = pa.array([t for _, t, _ in made], pa.string())
        for at, data, offsets in text_runs(column, lower=False):
            some = made[at : at + len(offsets) - 1]
            for _, _, h, found, tags in _cut(data, offsets, figures[[m[0] for m in some]], offsets[:-1] * 0, [_byte_places(t, s) for _, t, s in some]):
                yield 3, h, found, tags


def _near(text: str, a: int, b: int, around: int = 120) -> tuple[str, int, int]:
    """The line of a span, as far as `around` characters about it, and the span in it."""
    start, end = max(text.rfind("\n", 0, a) + 1, a - around), min(x if (x := text.find("\n", b)) >= 0 else len(text), b + around)
    return text[start:end], a - start, b - start


def _cut(data: np.ndarray, offsets: np.ndarray, figures: np.ndarray, begins: np.ndarray, spans: list[list[tuple[int, int]]]) -> Iterator[tuple[int, int, int, np.ndarray, np.ndarray]]:
    """(text, sort, hash, features, tags) of the segments of a run of texts whose secrets lie at `spans` (in bytes),
    but for those with other tokens that look like values."""
    starts, ends, line, text = tokens(data, offsets)
    if not len(starts):
        return
    own = own_codes(data, starts, ends)
    found = features(own, line, figures[text])
    y = np.zeros(len(starts), np.int8)
    for i, own_spans in enumerate(spans):
        for a, b in own_spans:
            a, b = a - begins[i] + offsets[i], b - begins[i] + offsets[i]
            here = slice(int(np.searchsorted(ends, a, "right")), int(np.searchsorted(starts, b)))
            if a < offsets[i + 1] and b > offsets[i] and here.start < here.stop:
                y[here] = INSIDE
                y[here.start] = BEGIN
    heads = np.flatnonzero(np.concatenate(([True], line[1:] != line[:-1])))
    place = np.arange(len(line)) - np.repeat(heads, np.diff(np.append(heads, len(line))))
    cuts = np.flatnonzero(place % SEGMENT_TOKENS == 0)
    stops = np.append(cuts[1:], len(line))
    hashes = word_hashes(data, starts[cuts], ends[stops - 1])
    notable = (own[:, 2] > 0) | np.isin(own[:, NAME], [1 + ord("="), 1 + ord(":")])
    sort = np.where(np.add.reduceat(y, cuts, dtype=np.int64) > 0, 0, np.where(np.add.reduceat(notable, cuts, dtype=np.int64) > 0, 1, 2))
    # no pattern tagged them, yet they look like values: whether they are secrets isn't known
    doubtful = (y == OUT) & (own[:, 1] >= 6) & (own[:, 2] == 1) & (own[:, 6] >= 3)
    unknown = np.add.reduceat(doubtful, cuts, dtype=np.int64) > 0
    for k, h, a, b in zip(sort[~unknown], hashes[~unknown], cuts[~unknown], stops[~unknown]):
        tags = y[a:b].copy()
        if tags[0] == INSIDE:
            tags[0] = BEGIN
        yield int(text[a]), int(k), int(h), found[a:b], tags


def training_segments(docs: DataFrame, scratch: Scratch, *, sample: int, most: int) -> tuple[list[np.ndarray], list[np.ndarray]]:
    """Features and tags of about `most` different segments of each sort, chosen by a hash of their words out of about
    `sample` texts, which are chosen by a hash as well, and with names masked again. Only these meet on the driver."""
    texts = docs.where("text is not null").select(F.col("text").cast("string").alias("text"))
    total, grain = texts.count(), 1 << 30
    if total > sample:
        texts = texts.where(F.pmod(F.xxhash64("text"), F.lit(grain)) < int(grain * sample / total))
    sort_shares = {2: 64, 1: 4, 0: 1, 3: 1}  # of what is common only so much is looked at where a text is long

    def run(batches):
        for batch in batches:
            out = []
            for k, h, found, tags in segments(pc.fill_null(batch.column(0), "")):
                if mix(np.array([h], U64))[0] % U64(sort_shares[k]) == 0:
                    out.append((k, h % (1 << 62), found.astype("<i4").tobytes(), tags.tobytes()))
            for at in range(0, len(out), 2000):
                k, h, f, y = zip(*out[at : at + 2000])
                yield pa.RecordBatch.from_arrays([pa.array(k, pa.int32()), pa.array(h, pa.int64()), pa.array(f, pa.binary()), pa.array(y, pa.binary())], ["sort", "h", "found", "tags"])

    held = scratch.save(texts.transform(batched, run, "sort int, h long, found binary, tags binary").dropDuplicates(["sort", "h"]), "segments")
    counts = {r["sort"]: r["n"] for r in held.groupBy("sort").agg(F.count("*").alias("n")).collect()}  # four rows
    if not counts.get(0):
        return [], []
    share = F.lit(0)
    for k, n in counts.items():
        share = F.when(F.col("sort") == k, F.lit(int(grain * min(1.0, most * (3 if k == 3 else 1) / n)))).otherwise(share)
    got = held.where(F.pmod(F.xxhash64("h"), F.lit(grain)) <= share).orderBy("sort", "h").toArrow()
    found = [np.frombuffer(f, "<i4").reshape(-1, len(SIZES)) for f in got.column("found").to_pylist()]
    tags = [np.frombuffer(y, np.int8) for y in got.column("tags").to_pylist()]
    again = [i for i, k in enumerate(got.column("sort").to_pylist()) if k < 2]
    return [*found, *(masked(found[i]) for i in again)], [*tags, *(tags[i] for i in again)]


def fit(docs: DataFrame, *, sample: int = SAMPLE, most: int = SEGMENTS) -> Field | None:
    """The field of a bounded sample (see `training_segments`); None where the patterns find no secret in it."""
    scratch = Scratch(docs.sparkSession, "secrets")
    sequences, tags = training_segments(docs, scratch, sample=sample, most=most)
    scratch.drop()
    if not sequences:
        return None
    field = train(sequences, tags)
    del sequences, tags
    release()
    return field


def field_spans(field: Field, data: np.ndarray, offsets: np.ndarray, figures: np.ndarray) -> list[tuple[int, int, int]]:
    """(text, start, end) in bytes of the tagged spans, less full stops at their ends."""
    starts, ends, line, text = tokens(data, offsets)
    if not len(starts):
        return []
    scores = np.zeros((len(starts), 3), np.float32)
    own, step = own_codes(data, starts, ends), 200_000
    for i in range(0, len(starts), step):  # with three tokens more on each side, whose names are seen from here
        a, b = max(0, i - 3), min(len(starts), i + step + 3)
        scores[i : i + step] = field.emissions(own[a:b], line[a:b], figures, text[a:b])[i - a : i - a + step]
    tags = field.decode(scores, line)
    out = []
    for b in np.flatnonzero(tags == BEGIN):
        e = b + 1
        while e < len(tags) and tags[e] == INSIDE and line[e] == line[b]:
            e += 1
        start, end = int(starts[b]), int(ends[e - 1])
        while end > start + 1 and data[end - 1] == 46:
            end -= 1
        out.append((int(text[b]), start - int(offsets[text[b]]), end - int(offsets[text[b]])))
    return out


def spans_of(texts: list[str], field: Field | None) -> list[list[tuple[int, int, int]]]:
    """(start, end, kind) of every text in code points: the base spans and the field's that touch none of them."""
    out = [base_spans(t) for t in texts]
    if field is None:
        return out
    added: dict[int, list[tuple[int, int]]] = {}
    for rows, begins, data, offsets, figures in line_runs(pa.array(texts, pa.string())):
        for i, a, b in field_spans(field, data, offsets, figures):
            added.setdefault(int(rows[i]), []).append((a + int(begins[i]), b + int(begins[i])))
    for row, spans in added.items():
        if not texts[row].isascii():
            raw = np.frombuffer(texts[row].encode(), np.uint8)
            upto = np.cumsum(np.concatenate(([0], (raw & 0xC0) != 0x80)), dtype=np.int32)  # characters before each byte
            spans = [(int(upto[a]), int(upto[b])) for a, b in spans]
        base = _apart([s[:2] for s in out[row]])
        begin = np.array([s[0] for s in base], np.int64)
        for a, b in spans:
            before = int(np.searchsorted(begin, b)) - 1  # the last base span that begins ahead of the end
            if before < 0 or base[before][1] <= a:
                out[row].append((a, b, 3))
    return [sorted(s, key=lambda x: (x[0], x[2])) for s in out]


def _said(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, b, k in spans)


def scan(docs: DataFrame, *, sample: int = SAMPLE, most: int = SEGMENTS) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans: one row per row of `docs` (doc_id, text; other columns are not read).

    Null and empty texts have no spans; a null doc_id stays null; repeated rows
    are each scanned. An empty table gives an empty one. `sample` and `most`
    bound what the field is fitted on; every text is scanned whole.
    """
    docs = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"))
    held = docs.sparkSession.sparkContext.broadcast(fit(docs, sample=sample, most=most))

    def run(batches):
        for whole in batches:
            for at in range(0, whole.num_rows, 500):
                batch = whole.slice(at, 500)
                texts = [t or "" for t in batch.column(1).to_pylist()]
                found = spans_of(texts, held.value)
                counts = [pa.array([sum(s[2] == k for s in x) for x in found], pa.int64()) for k in range(3)]
                base = [hashlib.sha256(_said([s for s in x if s[2] < 3]).encode()).hexdigest() for x in found]
                yield pa.RecordBatch.from_arrays([batch.column(0), *counts, pa.array(base, pa.string()), pa.array([_said(x) for x in found], pa.string())], ["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans"])

    return docs.transform(batched, run, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string")


def redact(docs: DataFrame, *, mark: str = "<secret>", sample: int = SAMPLE, most: int = SEGMENTS) -> DataFrame:
    """`docs`, all rows and columns, with the secret parts of texts replaced by the mark: values of assignments, whole
    matches of the other kinds and the field's spans. Null texts stay null; no other column is read or changed."""
    held = docs.sparkSession.sparkContext.broadcast(fit(docs, sample=sample, most=most))
    at = docs.columns.index("text")

    def clean(text: str, spans: list[tuple[int, int, int]]) -> str:
        out, done = [], 0
        for a, b in _apart([*value_spans(text), *((a, b) for a, b, k in spans if k == 3)]):
            out += [text[done:a], mark]
            done = b
        return "".join(out) + text[done:]

    def run(batches):
        for whole in batches:
            for first in range(0, whole.num_rows, 500):
                batch = whole.slice(first, 500)
                raw = batch.column(at).to_pylist()
                found = spans_of([t or "" for t in raw], held.value)
                new = pa.array([clean(t, s) if t and s else t for t, s in zip(raw, found)], pa.string())
                yield pa.RecordBatch.from_arrays([new if i == at else c for i, c in enumerate(batch.columns)], batch.schema.names)

    return docs.transform(batched, run, docs.schema)
