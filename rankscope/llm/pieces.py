"""SentencePiece encoding and decoding as a weighted finite-state transducer.

The compiled machine is normaliser o pieces o neighbours. The normaliser is a deterministic
transducer that rewrites by longest rule, as the model file has it, squeezes and marks spaces and
adds the leading one. Piece arcs read a piece's characters and write its id; a character that no
piece has gets an arc that writes its bytes. For a unigram model an arc weighs the negated score.
A merge model has no weights a piece: there the neighbour machine weighs a pair of pieces 0 where
merging their joined text gives back just that pair, and infinity elsewhere. Merges are local, so
a path whose neighbours all weigh 0 is the model's own segmentation, and it is the only finite
one. Either way encoding is the shortest path in the tropical semiring (min, +) of the machine
composed with the input.

The machine lies in flat arrays: transitions and merges in hash tables, the merge history of each
piece in one array. Where no piece spans a place, the composition falls apart there; the parts are
words. The distinct words of about 1 MB of text are composed at once, position by position.
"""

from __future__ import annotations

import itertools
import math
import re
from collections.abc import Iterable, Iterator

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from rankscope.llm.common import CACHE

SPACE = "▁"
MERGES, UNIGRAM = "merges", "unigram"
#: Characters of text whose words are composed at once, and characters of a word that are.
SLICE, LONG = 1_000_000, 200
#: What a character without a piece costs beyond the worst piece, in a unigram model. Fixed value of the format.
PENALTY = 10.0
KNUTH = np.uint64(0x9E3779B97F4A7C15)
FREE = -1


class Table:
    """Whole numbers from 0 up to other ones from 0 up, in open addressing; find() takes arrays."""

    def __init__(self, keys: np.ndarray | None = None, values: np.ndarray | None = None):
        self.n = 0
        self._sized(1 << 10)
        if keys is not None:
            self.add(keys, values)

    def _sized(self, size: int) -> None:
        self.shift = np.uint64(64 - size.bit_length() + 1)
        self.mask = size - 1
        self.keys, self.values = np.full(size, FREE, np.int64), np.full(size, FREE, np.int64)

    def slots(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.view(np.uint64) * KNUTH) >> self.shift).astype(np.int64)

    def add(self, keys: np.ndarray, values: np.ndarray) -> None:
        """Distinct keys that are not in the table yet."""
        if 2 * (self.n + len(keys)) > self.mask + 1:
            some = self.keys != FREE
            keys, values = np.concatenate([self.keys[some], keys]), np.concatenate([self.values[some], values])
            self.n = 0
            self._sized(1 << (4 * len(keys)).bit_length())
        self.n += len(keys)
        at = self.slots(keys)
        while len(keys):
            free = np.flatnonzero(self.keys[at] == FREE)
            _, first = np.unique(at[free], return_index=True)
            won = free[first]
            self.keys[at[won]], self.values[at[won]] = keys[won], values[won]
            rest = np.ones(len(keys), bool)
            rest[won] = False
            keys, values, at = keys[rest], values[rest], (at[rest] + 1) & self.mask

    def find(self, wanted: np.ndarray) -> np.ndarray:
        """The value of each key, FREE where there is none."""
        out = np.full(len(wanted), FREE, np.int64)
        at, left = self.slots(wanted), None
        while True:
            held = self.keys[at]
            hit = held == wanted
            if left is None:
                out = np.where(hit, self.values[at], FREE)
                left = np.flatnonzero(~hit & (held != FREE))
            else:
                out[left[hit]] = self.values[at[hit]]
                more = ~hit & (held != FREE)
                left, at, wanted = left[more], at[more], wanted[more]
                at = (at + 1) & self.mask
                if not len(left):
                    return out
                continue
            if not len(left):
                return out
            at, wanted = (at[left] + 1) & self.mask, wanted[left]


class Normaliser:
    """A deterministic transducer over characters: the longest rule at a place, else the character itself."""

    def __init__(self, rules: dict[str, str] | None = None, prefix: bool = True, squeeze: bool = False):
        self.prefix, self.squeeze = prefix, squeeze
        self.arcs: dict[tuple[int, str], int] = {}
        self.writes: dict[int, str] = {}
        states = 1
        for source, target in (rules or {}).items():
            at = 0
            for c in source:
                if (at, c) not in self.arcs:
                    self.arcs[at, c] = states
                    states += 1
                at = self.arcs[at, c]
            self.writes[at] = target
        self.starts = frozenset(c for at, c in self.arcs if not at)

    def rewritten(self, text: str) -> str:
        if self.starts.isdisjoint(text):
            return text
        out, at, n = [], 0, len(text)
        while at < n:
            state, end, took, wrote = 0, at, at + 1, text[at]
            while end < n and (state := self.arcs.get((state, text[end]), -1)) >= 0:
                end += 1
                if state in self.writes:
                    took, wrote = end, self.writes[state]
            out.append(wrote)
            at = took
        return "".join(out)

    def __call__(self, text: str) -> str:
        if self.starts:
            text = self.rewritten(text)
        if self.squeeze:
            text = re.sub("  +", " ", text).strip(" ")
        return (SPACE if self.prefix and text else "") + text.replace(" ", SPACE)


class Machine:
    """The compiled transducer.

    pieces: (text, score, kind) by id, kind `normal`, `byte`, `control` or `unknown`.
    """

    def __init__(self, pieces: list[tuple[str, float, str]], kind: str, rules: dict[str, str] | None = None, prefix: bool = True, squeeze: bool = False, end: int = 2):
        self.kind, self.end, self.normal = kind, end, Normaliser(rules, prefix, squeeze)
        self.arcs = {t: i for i, (t, _, k) in enumerate(pieces) if k == "normal"}
        self.texts = [t for t, _, _ in pieces]
        self.scores = np.array([s for _, s, _ in pieces], np.float64)
        self.bytes = {int(t[3:5], 16): i for i, (t, _, k) in enumerate(pieces) if k == "byte"}
        self.byte_ids = np.array([self.bytes.get(b, 0) for b in range(256)], np.int32)
        self.unknown = next((i for i, (_, _, k) in enumerate(pieces) if k == "unknown"), 0)
        self.worst = PENALTY - min((s for _, s, k in pieces if k == "normal"), default=0.0)
        of_byte = {i: bytes([b]) for b, i in self.bytes.items()}
        self.outputs = [of_byte.get(i, b"" if k != "normal" else t.replace(SPACE, " ").encode()) for i, (t, _, k) in enumerate(pieces)]
        #: Words may be encoded apart where no piece goes over a space from the left, nor unknown ones run into each other.
        self.apart = SPACE in self.arcs and not any(re.search(f"[^{SPACE}]{SPACE}", t) for t in self.arcs)
        self._compile_arcs()
        if kind == MERGES:
            self._compile_merges()

    def _compile_arcs(self) -> None:
        """Transitions state << 21 | character -> state, and the piece that ends in a state."""
        states, ends, steps = 1, [FREE], {}
        for t, i in self.arcs.items():
            at = 0
            for c in t:
                key = at << 21 | ord(c)
                if key not in steps:
                    steps[key] = states
                    states += 1
                    ends.append(FREE)
                at = steps[key]
            ends[at] = i
        self.steps = Table(np.fromiter(steps, np.int64, len(steps)), np.fromiter(steps.values(), np.int64, len(steps)))
        self.ends = np.array(ends, np.int64)

    def _compile_merges(self) -> None:
        """By piece: the score of each merge that makes it, and the first and last symbol before each; and what two symbols merge to."""
        symbols = dict(self.arcs)
        for t in self.arcs:
            for c in t:
                symbols.setdefault(c, len(self.texts) + len(symbols))
        merged = {}
        for t, i in self.arcs.items():
            for cut in range(1, len(t)):
                a, b = symbols.get(t[:cut]), symbols.get(t[cut:])
                if a is not None and b is not None:
                    merged[a << 20 | b] = i
        self.merged = Table(np.fromiter(merged, np.int64, len(merged)), np.fromiter(merged.values(), np.int64, len(merged)))
        self.at, self.whole = np.zeros(len(self.texts), np.int64), np.zeros(len(self.texts), bool)
        scores, firsts, lasts = [], [], []
        for t, i in self.arcs.items():
            parts, self.at[i] = [symbols[c] for c in t], len(scores)
            while True:
                firsts.append(parts[0])
                lasts.append(parts[-1])
                best, place, piece = -math.inf, -1, -1
                for k, (a, b) in enumerate(itertools.pairwise(parts)):
                    j = merged.get(a << 20 | b)
                    if j is not None and self.scores[j] > best:
                        best, place, piece = self.scores[j], k, j
                scores.append(best)
                if place < 0:
                    break
                parts[place : place + 2] = [piece]
            self.whole[i] = len(parts) == 1
        self.merge_scores, self.firsts, self.lasts = np.array(scores), np.array(firsts, np.int64), np.array(lasts, np.int64)

    def neighbours(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Whether right may follow left: no merge over their boundary ever comes before the merges inside them. left is negative after no piece."""
        fine = self.whole[right] & (left < 0)
        live = np.flatnonzero(self.whole[right] & (left >= 0))
        i, j = self.at[left[live]], self.at[right[live]]
        while len(live):
            over = self.merged.find(self.lasts[i] << 20 | self.firsts[j])
            score = np.where(over >= 0, self.scores[over], -math.inf)
            a, b = self.merge_scores[i], self.merge_scores[j]
            broken = (score > a) & (score >= b)
            ahead = a >= b
            fine[live[~broken & ahead & (a == -math.inf)]] = True
            go = ~broken & ~(ahead & (a == -math.inf))
            live, i, j = live[go], i[go] + ahead[go], j[go] + ~ahead[go]
        return fine

    def paths(self, words: list[str], kept: Table) -> tuple[np.ndarray, np.ndarray]:
        """Ids on the shortest paths over normalised words, one after the other, and how many each has.

        kept holds neighbours of the merge model that were looked at before.
        """
        sizes = np.fromiter(map(len, words), np.int64, len(words))
        text = np.frombuffer("".join(words).encode("utf-32-le"), np.uint32).astype(np.int64)
        first = np.cumsum(sizes) - sizes
        # a place between characters has the number of the character behind it plus that of its word
        word = np.repeat(np.arange(len(words)), sizes)
        start, stop = np.repeat(first, sizes), np.repeat(first + sizes, sizes)
        here, state, depth, arcs = np.arange(len(text)), np.zeros(len(text), np.int64), 0, []
        single = np.zeros(len(text), bool)
        while len(here):
            state = self.steps.find(state << 21 | text[here + depth])
            some = state >= 0
            here, state, depth = here[some], state[some], depth + 1
            piece = self.ends[state]
            written = piece >= 0
            arcs.append((here[written], np.full(int(written.sum()), depth), piece[written]))
            if depth == 1:
                single[here[written]] = True
            inside = here + depth < stop[here]
            here, state = here[inside], state[inside]
        bare = np.flatnonzero(~single)
        arcs.append((bare, np.ones(len(bare), np.int64), np.full(len(bare), -2)))
        at, length, piece = (np.concatenate(x) for x in zip(*arcs, strict=True))
        order = np.argsort((at - start[at]).astype(np.int32), kind="stable")
        at, length, piece = at[order], length[order], piece[order]
        bounds = np.concatenate([[0], np.cumsum(np.bincount(at - start[at], minlength=1))])
        cost, came, wrote = np.full(len(text) + len(words), math.inf), np.zeros(len(text) + len(words), np.int64), np.full(len(text) + len(words), FREE, np.int64)
        cost[first + np.arange(len(words))] = 0.0
        wrote[first + np.arange(len(words))] = -3  # nothing before
        for lo, hi in itertools.pairwise(bounds.tolist()):
            p = at[lo:hi]
            source = p + word[p]
            target, j = source + length[lo:hi], piece[lo:hi]
            if self.kind == MERGES:  # a place reached has no second finite path
                go = (cost[source] == 0) & (cost[target] == math.inf)
                source, target, j = source[go], target[go], j[go]
                real = np.flatnonzero(j >= 0)
                ok = np.ones(len(j), bool)
                ok[real] = self._may_follow(wrote[source[real]], j[real], kept)
                source, target, j = source[ok], target[ok], j[ok]
                cost[target] = 0.0
            else:
                reached = cost[source] + np.where(j >= 0, -self.scores[j], self.worst)
                go = reached < cost[target]
                source, target, j = source[go], target[go], j[go]
                cost[target] = reached[go]
            came[target], wrote[target] = source, j
        on = np.zeros(len(wrote), bool)
        back = first + sizes + np.arange(len(words))
        while len(back):
            back = back[wrote[back] != -3]
            on[back] = True
            back = came[back]
        places = np.flatnonzero(on)
        owner = np.searchsorted(first + np.arange(len(words)), places, "right") - 1
        return self._written(wrote[places], text[came[places] - owner], owner, len(words))

    def _may_follow(self, left: np.ndarray, right: np.ndarray, kept: Table) -> np.ndarray:
        key = (left + 3) << 20 | right
        known = kept.find(key)
        new = np.unique(key[known == FREE])
        if len(new):
            if kept.n > 4 * CACHE:
                kept.__init__()
                return self._may_follow(left, right, kept)
            kept.add(new, self.neighbours((new >> 20) - 3, new & ((1 << 20) - 1)).astype(np.int64))
            known = kept.find(key)
        return known == 1

    def _written(self, ids: np.ndarray, behind: np.ndarray, owner: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        """Ids with characters that have no piece as their bytes, or runs of them as one unknown piece."""
        bare = ids == -2
        if bare.any():
            if self.bytes:
                raw = [chr(c).encode() for c in behind[bare].tolist()]
                times = np.ones(len(ids), np.int64)
                times[bare] = [len(x) for x in raw]
                ids, owner, bare = np.repeat(ids, times), np.repeat(owner, times), np.repeat(bare, times)
                ids[bare] = self.byte_ids[np.frombuffer(b"".join(raw), np.uint8)]
            else:
                again = np.concatenate([[False], bare[1:] & bare[:-1] & (owner[1:] == owner[:-1])])
                ids = np.where(bare, self.unknown, ids)[~again]
                owner = owner[~again]
        return ids.astype(np.int32), np.bincount(owner, minlength=n)

    def long_path(self, word: str, kept: Table) -> np.ndarray:
        """As paths(), of one long word: arcs are found where the path gets to, so that steps are few and small."""
        n = len(word)
        cost, came, wrote = [0.0] + [math.inf] * n, [0] * (n + 1), [FREE] * (n + 1)
        wrote[0] = -3
        longest = max(map(len, self.arcs), default=1)
        for start in range(n):
            if cost[start] == math.inf:
                continue
            found = [(start + k, self.arcs[word[start : start + k]]) for k in range(1, min(longest, n - start) + 1) if word[start : start + k] in self.arcs]
            if self.kind == MERGES:
                found = [(e, j) for e, j in found if cost[e] == math.inf]
                if found:
                    right = np.array([j for _, j in found], np.int64)
                    fine = self._may_follow(np.full(len(found), wrote[start], np.int64), right, kept)
                    found = [x for x, y in zip(found, fine.tolist(), strict=True) if y]
            for e, j in found:
                reached = 0.0 if self.kind == MERGES else cost[start] - self.scores[j]
                if reached < cost[e]:
                    cost[e], came[e], wrote[e] = reached, start, j
            if word[start] not in self.arcs and (reached := cost[start] + (0.0 if self.kind == MERGES else self.worst)) < cost[start + 1]:
                cost[start + 1], came[start + 1], wrote[start + 1] = reached, start, -2
        ids, behind = [], []
        while n:
            ids.append(wrote[n])
            behind.append(ord(word[came[n]]))
            n = came[n]
        return self._written(np.array(ids[::-1], np.int64), np.array(behind[::-1], np.int64), np.zeros(len(ids), np.int64), 1)[0]


def charsmap(blob: bytes) -> dict[str, str]:
    """The rules of a compiled normaliser: the size of a double array, the array, and the targets, ended by zeros."""
    if not blob:
        return {}
    size = int.from_bytes(blob[:4], "little")
    units, targets = np.frombuffer(blob[4 : 4 + size], np.uint32).tolist(), blob[4 + size :]
    offset = lambda u: (u >> 10) << ((u & (1 << 9)) >> 6)
    out, todo = {}, [(offset(units[0]), b"")]
    while todo:
        at, source = todo.pop()
        for c in range(256):
            place = at ^ c
            if place >= len(units) or (u := units[place]) & (1 << 31 | 0xFF) != c:
                continue
            below = place ^ offset(u)
            if u >> 8 & 1:
                value = units[below] & ((1 << 31) - 1)
                out[(source + bytes([c])).decode()] = targets[value : targets.index(0, value)].decode()
            if c:
                todo.append((below, source + bytes([c])))
    return out


def load(path: str) -> Machine:
    """Compiles a model file with its own normaliser, spaces and kind.

    Merge and unigram models are read. Models that match user-defined pieces first, put spaces
    behind words, keep them unmarked, or are of whole words or characters raise an error.
    """
    from sentencepiece import sentencepiece_model_pb2

    with open(path, "rb") as f:
        return compiled(sentencepiece_model_pb2.ModelProto.FromString(f.read()))


def compiled(model) -> Machine:
    """The machine of a model in its public message form."""
    kinds = {1: "normal", 2: "unknown", 3: "control", 5: "control", 6: "byte"}
    how, norm = model.trainer_spec, model.normalizer_spec
    if how.model_type not in (1, 2) or how.treat_whitespace_as_suffix or not norm.escape_whitespaces or any(p.type not in kinds for p in model.pieces):
        raise ValueError("only merge and unigram models with spaces marked before words and without user-defined pieces are compiled")
    pieces = [(p.piece, p.score, kinds[p.type]) for p in model.pieces]
    end = next((i for i, p in enumerate(pieces) if p[0] == how.eos_piece and p[2] == "control"), 2)
    return Machine(pieces, UNIGRAM if how.model_type == 1 else MERGES, charsmap(norm.precompiled_charsmap), norm.add_dummy_prefix, norm.remove_extra_whitespaces, end)


class Encoder:
    """Encodes texts; keeps the paths of words seen, up to CACHE of them."""

    def __init__(self, machine: Machine):
        self.machine, self.kept = machine, Table()
        self._empty()

    def _empty(self) -> None:
        self.index: dict[str, int] = {}
        self.ids = np.zeros(0, np.int32)
        self.starts, self.counts, self.same = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, bool)

    def _learn(self, words: list[str]) -> None:
        """Paths of new words, which are parts of normalised text."""
        m = self.machine
        short = [w for w in words if len(w) <= LONG]
        ids, counts = m.paths(short, self.kept) if short else (np.zeros(0, np.int32), np.zeros(0, np.int64))
        more = [m.long_path(w, self.kept) for w in words if len(w) > LONG]
        counts = np.concatenate([counts, [len(x) for x in more]]).astype(np.int64)
        ids = np.concatenate([ids, *more])
        same = self._decodes([*short, *(w for w in words if len(w) > LONG)], ids, counts)
        self.index.update(zip(itertools.chain(short, (w for w in words if len(w) > LONG)), range(len(self.index), len(self.index) + len(words)), strict=True))
        self.starts = np.concatenate([self.starts, len(self.ids) + np.cumsum(counts) - counts])
        self.ids, self.counts, self.same = np.concatenate([self.ids, ids]), np.concatenate([self.counts, counts]), np.concatenate([self.same, same]).astype(bool)

    def _decodes(self, words: list[str], ids: np.ndarray, counts: np.ndarray) -> np.ndarray:
        """By word: whether the outputs of its ids are its text."""
        out = list(map(self.machine.outputs.__getitem__, ids.tolist()))
        want = [w.replace(SPACE, " ").encode() for w in words]
        sizes = np.zeros(len(words), np.int64)
        np.add.at(sizes, np.repeat(np.arange(len(words)), counts), np.fromiter(map(len, out), np.int64, len(out)))
        if b"".join(out) == b"".join(want) and (sizes == np.fromiter(map(len, want), np.int64, len(want))).all():
            return np.ones(len(words), bool)
        ends = np.cumsum(counts).tolist()
        return np.array([b"".join(out[e - n : e]) == w for e, n, w in zip(ends, counts.tolist(), want, strict=True)], bool)

    def _encoded(self, words: list[str]) -> tuple[np.ndarray, np.ndarray, bool]:
        """Ids of words one after the other, the number of ids of each, and whether decoding gives them back."""
        if len(self.index) > CACHE:
            self._empty()
        new = list(set(words).difference(self.index))
        if new:
            self._learn(new)
        at = np.fromiter(map(self.index.__getitem__, words), np.int64, len(words))
        counts = self.counts[at]
        ends = np.cumsum(counts)
        place = np.repeat(self.starts[at] - ends + counts, counts) + np.arange(int(ends[-1]) if len(ends) else 0)
        return self.ids[place], counts, self.same[at]

    def encode_all(self, texts: Iterable[str]) -> tuple[list[np.ndarray], list[bool]]:
        """The ids of each text, and whether its decoding is the text, marks taken for spaces."""
        m, ids, same = self.machine, [], []
        held: list[tuple[list[str], bool]] = []
        size = 0

        def flush() -> None:
            nonlocal size
            flat, counts, fine = self._encoded([w for ws, _ in held for w in ws])
            ends = np.concatenate([[0], np.cumsum(counts)])
            at = 0
            for ws, goes_on in held:
                part, good = flat[ends[at] : ends[at + len(ws)]], bool(fine[at : at + len(ws)].all())
                at += len(ws)
                if goes_on:
                    ids[-1].append(part)
                    same[-1] = same[-1] and good
                else:
                    ids.append([part])
                    same.append(good)
            held.clear()
            size = 0

        exact = []
        for t in texts:
            whole = m.normal(t)
            exact.append(whole[bool(m.normal.prefix and whole) :] == t.replace(" ", SPACE))
            first = True
            for part in segments(whole, SLICE) if m.apart else [whole]:
                held.append((parts(part) if m.apart else [part] if part else [], not first))
                first, size = False, size + len(part)
                if size >= SLICE:
                    flush()
        if held:
            flush()
        return [np.concatenate(x) if len(x) > 1 else x[0] for x in ids], [a and b for a, b in zip(same, exact, strict=True)]

    def encode(self, text: str) -> np.ndarray:
        return self.encode_all([text])[0][0]


def segments(whole: str, size: int) -> Iterator[str]:
    """whole cut before words into parts of about size characters."""
    at = 0
    while len(whole) - at > size:
        cut = at + size
        while (cut := whole.find(SPACE, cut)) >= 0 and whole[cut - 1] == SPACE:
            cut += 1
        if cut < 0:
            break
        yield whole[at:cut]
        at = cut
    yield whole[at:]


def parts(whole: str) -> list[str]:
    """Words of normalised text, each with the marks before it."""
    if whole[:1] == SPACE and SPACE + SPACE not in whole and whole[-1] != SPACE:
        return [SPACE + w for w in whole[1:].split(SPACE)]
    return re.findall(f"{SPACE}+[^{SPACE}]*|^[^{SPACE}]+", whole)


def decode(machine: Machine, ids: list[int]) -> str:
    """Text of ids; ill-formed byte runs become replacement characters, unknown ids nothing."""
    out = machine.outputs
    text = b"".join([out[i] for i in ids if 0 <= i < len(out)]).decode("utf-8", "replace")
    return text[1:] if machine.normal.prefix and text.startswith(" ") else text


def encoded(docs: DataFrame, model: str, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """keep's columns with ids, n_tokens and round_trip (decoding gives the text back), a row a row of docs.

    Null text: null ids, n_tokens 0, round_trip null. Empty text: no ids. The mark character
    itself in a text decodes to a space, as the format has it; round_trip counts that as equal,
    and is false where the model's normaliser or unknown pieces change the text. Whole texts of
    any length. Other columns of docs are not read, whatever they are named.
    """
    held = docs.sparkSession.sparkContext.broadcast(load(model))  # as large as the model, whatever the input

    def kernel(batches: Iterator):
        import pyarrow as pa

        encoder = Encoder(held.value)
        for batch in batches:
            texts = batch.column(len(keep)).to_pylist()
            found, same = encoder.encode_all([t or "" for t in texts])
            sizes = np.fromiter(map(len, found), np.int64, len(found))
            ends = np.concatenate([[0], sizes.cumsum()])
            null = np.array([t is None for t in texts], bool)
            flat = pa.array(np.concatenate(found) if found else np.zeros(0, np.int32), pa.int32())
            ids = pa.ListArray.from_arrays(pa.array(ends.astype(np.int32), pa.int32(), mask=np.append(null, False)), flat)
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(keep)], ids, pa.array(sizes, pa.int64()), pa.array(np.array(same, bool), pa.bool_(), mask=null)], [*keep, "ids", "n_tokens", "round_trip"])

    out = T.StructType([*[docs.schema[c] for c in keep], T.StructField("ids", T.ArrayType(T.IntegerType())), T.StructField("n_tokens", T.LongType()), T.StructField("round_trip", T.BooleanType())])
    return docs.select(*[docs[c] for c in keep], docs["text"].alias("_text")).mapInArrow(kernel, out)


def decoded(rows: DataFrame, model: str, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """keep's columns with the text of ids; null ids give null text."""
    held = rows.sparkSession.sparkContext.broadcast(load(model))

    def kernel(batches: Iterator):
        import pyarrow as pa

        for batch in batches:
            texts = [None if ids is None else decode(held.value, ids) for ids in batch.column(len(keep)).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(keep)], pa.array(texts, pa.string())], [*keep, "text"])

    return rows.select(*[rows[c] for c in keep], rows["ids"].alias("_ids")).mapInArrow(kernel, T.StructType([*[rows.schema[c] for c in keep], T.StructField("text", T.StringType())]))


#: Model of the registered queries where the session names none.
GIVEN = "/opt/tokenizers/piece_bpe_32k.model"


def model_path(spark: SparkSession) -> str:
    """The model file of the registered queries: the session's rankscope.pieces.model, else the given one."""
    return spark.conf.get("rankscope.pieces.model", GIVEN)
