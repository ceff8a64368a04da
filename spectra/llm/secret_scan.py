"""Secret scanning: fixed patterns, and a linear-chain conditional random field over tokens.

Tokens are runs of non-space characters. The field tags each as outside, begin or inside of a secret from its own shape,
the shapes of its neighbours, the neighbouring words themselves (the one after and two before, of a vocabulary learned in
training) and features of the file, plus weights of neighbouring tags, and is decoded by Viterbi.
A token whose margin for *outside* exceeds what any change of tags around it could win is outside in every best
sequence, so the chain is cut there and only the short runs between such tokens are decoded, many at a time.

The weights are fitted on the driver, by gradient ascent on the likelihood, to sentences made from templates with a
fixed seed: secrets in several notations among prose, numbers, dates, addresses and other harmless tokens. No table is
read for it. Spans of the patterns always stay; the field's spans that touch none of them are added as kind ``model``.

Defined results: a null or empty text has no spans; rows with a null id keep it; repeated rows are scanned each;
columns other than id and text are not carried.
"""

from __future__ import annotations

import bisect
import collections
import functools
import itertools
import math
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

# The base patterns, their least lengths and the order of kinds.
KINDS = ("assign", "access", "hex", "model")
_ASSIGN = re.compile(r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.ASCII)
_ACCESS = re.compile(r"AKIA[A-Z0-9]+")
_HEX = re.compile(r"[0-9a-f]+")
_LEAST = {"assign": 6, "access": 20, "hex": 24}

_QUICK_HEX = re.compile(r"[0-9a-f]{24}")
_TOKEN = re.compile(r"\S+")
_KEYWORD = re.compile(r"(?i:password|passwd|secret|token|api_?key|auth|bearer|credential|private)")
_KNOWN = re.compile(r"(?:AKIA|ASIA|gh[pousr]_|xox[abps]-|sk[-_]|pk_|eyJ|AIza|SG\.|glpat-)")
_CORE = re.compile(r"[A-Za-z0-9+/_=-]{8,}")
_KEY_PART = re.compile(r"""(?i:[\w-]*(?:password|passwd|secret|token|api_?key)[\w-]*)["']?[:=]["']?""")
_EDGES = "\"'`,;()[]{}<>"


def base_spans(text: str | None) -> list[tuple[int, int, str]]:
    """(start, end, kind) of the fixed patterns' matches, by start and then kind; of ``assign`` with its key."""
    if not text:
        return []
    out = [(*m.span(), "assign") for m in _ASSIGN.finditer(text) if m.end(1) - m.start(1) >= _LEAST["assign"]]
    out += [(*m.span(), "access") for m in _ACCESS.finditer(text) if m.end() - m.start() >= _LEAST["access"]]
    at = 0
    while m := _QUICK_HEX.search(text, at):  # the first 24 characters of a run of that many or more
        out.append((m.start(), at := _HEX.match(text, m.start()).end(), "hex"))
    return sorted(out, key=lambda s: (s[0], KINDS.index(s[2])))


# Features of a token by itself.
SHAPE = ("bias", "len<4", "len<8", "len<16", "len<32", "len>=32", "digits=0", "digits<half", "digits>=half", "all_digits", "letters_and_digits", "mixed_case_digits", "hex16", "core20_varied", "entropy>3.2", "entropy>4", "keyword", "ends_with_sign", "keyword_value", "known_prefix", "sign_inside", "dots", "at_sign", "slashes", "capital_first", "all_caps", "quoted", "dash_groups", "plain_word", "other_symbols")
FILE = ("keyword_in_file", "symbols_in_file")


def _entropy(core: str) -> float:
    kinds = set(core)
    if len(kinds) <= 9:  # then it can't exceed 3.2 bits, the lower of the two limits
        return 0.0
    return -sum((c := core.count(ch) / len(core)) * math.log2(c) for ch in kinds)


def _most_entropy(core: str) -> float:
    """Of the whole of a short token; of a long one, the largest over half-overlapping windows that cover all of it.

    Wide windows have as many kinds of characters as a short token can; narrow ones aren't diluted by plain parts.
    """
    if len(core) <= 256:
        return _entropy(core)
    most = 0.0
    for size in (256, 64):
        for at in (*range(0, len(core) - size, size // 2), len(core) - size):
            most = max(most, _entropy(core[at : at + size]))
            if most > 4:  # the higher of the two limits
                return most
    return most


def shape(token: str) -> tuple[int, ...]:
    n, core = len(token), token.strip(_EDGES)
    plain = core.isalpha()
    digits = 0 if plain else sum(map(str.isdigit, core))
    alpha = len(core) if plain else sum(map(str.isalpha, core))
    lower = core.islower()
    upper = not lower and core != core.lower()
    lower = lower or core != core.upper()
    entropy = _most_entropy(core)
    strong = _CORE.search(core) if digits > 2 else None
    sign = not plain and ("=" in core or ":" in core)
    on = (
        True, n < 4, 4 <= n < 8, 8 <= n < 16, 16 <= n < 32, n >= 32, digits == 0, 0 < digits < len(core) / 2, digits >= len(core) / 2 > 0, digits == len(core) > 0,
        digits > 0 and alpha > 0, digits > 0 and upper and lower, digits > 2 and bool(re.search(r"[0-9a-f]{16}", core)), bool(strong) and strong.end() - strong.start() >= 20, entropy > 3.2, entropy > 4.0,
        n > 3 and bool(_KEYWORD.search(core)), token[-1] in ":=", sign and bool(_KEY_PART.match(core)) and not core.endswith(("=", ":")), bool(_KNOWN.match(core)), sign, not plain and core.count(".") > 1, "@" in core, "/" in core,
        upper and core[:1].isupper() and not core[1:2].isupper(), upper and not lower and alpha > 2, token[0] in "\"'`", core.count("-") > 1, alpha == len(core) > 0, not plain and any(ch in "#$%&*|~^" for ch in core),
    )
    return tuple([i for i, x in enumerate(on) if x])


def file_features(text: str) -> np.ndarray:
    odd = sum(map(text.count, "={};")) / max(1, len(text))
    return np.array([bool(_KEYWORD.search(text)), odd > 0.01], float)


def word_of(token: str) -> str:
    return token.strip(_EDGES + ".:=!?").lower()


class Field:
    """Weights of tags outside, begin, inside: by token, by the token before and after, by file, and of tag pairs.

    ``words`` numbers the known words from 1; ``near_words`` has the weights of the word before, the one before that and
    the one after, of number 0 (any other word) none.
    """

    def __init__(self, own, before, after, file, step, words: dict[str, int], near_words: np.ndarray):
        self.own, self.before, self.after, self.file, self.step = own, before, after, file, step
        self.words, self.near_words = words, near_words

    @property
    def swing(self) -> float:
        """What the tags around a token can win at most when its tag is changed."""
        return 2 * float(self.step.max() - self.step.min())

    def scores(self, shapes: np.ndarray, words: np.ndarray, kind: np.ndarray, first: np.ndarray, file: np.ndarray) -> np.ndarray:
        """(tokens, 3) of tokens of the given kinds, rows of 0/1 shapes and word numbers; first marks starts of files."""
        own = shapes @ self.own
        prev, earlier, after = shapes @ self.before + self.near_words[0][words], self.near_words[1][words], shapes @ self.after + self.near_words[2][words]
        out = own[kind] + file @ self.file
        out[1:] += np.where(first[1:, None], 0, prev[kind[:-1]])
        out[2:] += np.where((first[1:-1] | first[2:])[:, None], 0, earlier[kind[:-2]])
        out[:-1] += np.where(first[1:, None], 0, after[kind[1:]])
        return out


def _forward_backward(s: np.ndarray, mask: np.ndarray, step: np.ndarray):
    """Tag marginals and expected tag pairs of padded sequences (n, length, 3); every place is scaled to sum to one."""
    length = s.shape[1]
    e, turn = np.exp(s - s.max(2, keepdims=True)), np.exp(step)
    fw, bw = np.empty_like(s), np.ones_like(s)
    fw[:, 0] = e[:, 0] / e[:, 0].sum(1, keepdims=True)
    for t in range(1, length):
        x = fw[:, t - 1] @ turn * e[:, t]
        fw[:, t] = np.where(mask[:, t, None], x / x.sum(1, keepdims=True), fw[:, t - 1])
    for t in range(length - 2, -1, -1):
        x = (e[:, t + 1] * bw[:, t + 1]) @ turn.T
        bw[:, t] = np.where(mask[:, t + 1, None], x / x.sum(1, keepdims=True), 1)
    tags = fw * bw
    tags *= mask[:, :, None] / tags.sum(2, keepdims=True)
    left, right = fw[:, :-1], e[:, 1:] * bw[:, 1:]
    share = mask[:, 1:] / np.einsum("nta,ab,ntb->nt", left, turn, right, optimize=True)
    return tags, np.einsum("nta,ntb,nt->ab", left, right, share, optimize=True) * turn


def made_sentences(count: int = 1600, seed: int = 11) -> list[list[tuple[str, int]]]:
    """(token, tag) sequences from templates: 0 outside, 1 begin, 2 inside."""
    rng = np.random.default_rng(seed)
    pick = lambda xs: xs[int(rng.integers(len(xs)))]
    low, up, num = "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789"
    syllables = "an be cht de ei en er es ga ha ing ion la le ly no ou que ra re ría sch st te th tion un wh ço äu ñe".split()

    def run(chars, n):
        return "".join(chars[int(i)] for i in rng.integers(len(chars), size=n))

    def word():
        w = "".join(pick(syllables) for _ in range(int(rng.integers(1, 9))))
        w = w.capitalize() if rng.random() < 0.15 else w
        return w + pick(["", "", "", "", ".", ",", "***", "$$$", "&&&"] if rng.random() < 0.3 else [""])

    def secret():
        return pick([lambda: run(num + "abcdef", int(rng.integers(16, 65))), lambda: run(low + up + num, int(rng.integers(16, 49))), lambda: run(low + up + num + "+/_-", int(rng.integers(20, 61))), lambda: "AKIA" + run(up + num, 16), lambda: "ghp_" + run(low + up + num, 36), lambda: "sk-" + run(low + up + num, 40), lambda: "xoxb-" + run(num, 11) + "-" + run(low + up + num, 24), lambda: "eyJ" + run(low + up + num + "_-", 40) + "." + run(low + up + num + "_-", 30), lambda: "AIza" + run(low + up + num + "_-", 35)])()

    def phrase():
        """A secret that only its neighbours give away, or a harmless token of the same looks."""
        return pick([lambda: word().strip(".,*$&") + run(num, int(rng.integers(1, 5))), lambda: run(low + num, int(rng.integers(6, 12))), lambda: run(low, 4).capitalize() + run(num, 2) + pick("!&%#") + run(low, 2), lambda: run(num, int(rng.integers(4, 7))), lambda: "-".join(run(low + num, 4) for _ in range(int(rng.integers(2, 4))))])()

    def key():
        return pick(["password", "passwd", "secret", "token", "api_key", "apikey", "API_KEY", "auth_token", "client_secret", "SECRET_KEY"])

    def planted():
        q = pick(["", '"', "'"])
        short = run(low + num, int(rng.integers(8, 16)))
        value = secret() if rng.random() < 0.75 else short
        form = int(rng.integers(12))
        if form > 8:  # told by the words before
            name = pick(["password", "passphrase", "passcode", "pwd", "passwd", "pin", "credential", "secret"])
            return [(pick(["my", "the", "your", "new", word()]), 0), (name, 0), (pick(["is", "is", "was", "to", "=>", "->"]), 0), (f"{q}{phrase()}{q}" + pick(["", ".", ","]), 1)]
        if form == 8:
            return [(pick(["api", "access", "license", "signing", "ssh"]), 0), ("key", 0), *([("is", 0)] if rng.random() < 0.5 else []), (phrase() if rng.random() < 0.5 else secret(), 1)]
        if form == 7:
            return [(pick(["login", "authenticate", "unlock", "decrypt"]), 0), (pick(["with", "using"]), 0), (phrase(), 1)]
        if form == 6:
            return [(phrase() if rng.random() < 0.5 else secret(), 1), (pick(["as", "for"]), 0), (pick(["password", "passphrase", "passcode", "pwd"]), 0)]
        if form == 0:
            return [(f"{key()}={q}{value}{q}", 1)]
        if form == 1:
            return [(key(), 0), (pick(["=", ":"]), 0), (f"{q}{value}{q}", 1)]
        if form == 2:
            return [(key() + pick([":", "="]), 0), (f"{q}{value}{q}", 1)]
        if form == 3:
            return [("Authorization:", 0), ("Bearer", 0), (secret(), 1)]
        if form == 4:
            return [("private", 0), ("key:", 0), (run(low + up + num + "+/", 32), 1), (run(low + up + num + "+/", 32), 2)]
        return [(secret(), 1)]

    def harmless():
        return pick([lambda: run(num, int(rng.integers(1, 17))), lambda: f"{run(num, 4)}-{run(num, 2)}-{run(num, 2)}", lambda: f"+{run(num, 2)}-{run(num, 3)}-{run(num, 4)}", lambda: f"{run(low, 6)}.{run(low, 5)}@{run(low, 7)}.com", lambda: f"{run(low, 5)}.{run(num, 2)}@{run(low, 4)}{run(num, 1)}.{run(low, 7)}.com{pick(['', '.', ','])}", lambda: f"https://{run(low, 8)}.org/{run(low, 5)}/{run(num, 4)}", lambda: f"{run(num, 1)}.{run(num, 2)}.{run(num, 1)}", lambda: run(up, int(rng.integers(2, 9))), lambda: f"{run(num, 3)}.{run(num, 2)}.{run(num, 3)}.{run(num, 1)}", lambda: "|", lambda: "=", lambda: ":", lambda: key(), lambda: pick(up) + pick(up) + run(num, 20), lambda: f"({run(num, 4)})", lambda: f"{run(low, 4)}_{run(low, 6)}", lambda: f"x = {run(num, 2)};".replace(" ", ""), lambda: f"{run(num, 4)}-{run(num, 4)}-{run(num, 4)}-{run(num, 4)}", lambda: f"{word()}{run(num, 1)}"])()

    def decoy():
        """The looks of a secret among words of no secret, and the words of a secret before no secret."""
        common = ["is", "was", "with", "for", "as", "to", "using", "my", "the", "your", "new"]
        form = int(rng.integers(5))
        if form == 0:
            return [(pick(["room", "model", "order", "flight", "version", "part", "ticket", "page", "chapter", "figure", "size", "batch", "total", "year", "count"]), 0), *([(pick(["is", "was"]), 0)] if rng.random() < 0.5 else []), (phrase(), 0)]
        if form == 1:
            return [(pick(["password", "passphrase", "passcode", "pwd", "pin", "secret", "key", "token"]), 0), (pick(["is", "was"]), 0), (pick(["wrong", "required", "invalid", "missing", "too", "not", "reset", "expired", word()]), 0)]
        if form == 2:
            return [(pick(["forgot", "change", "reset", "the", "a"]), 0), (pick(["password", "passcode", "key", "token", "secret", "login"]), 0), (word(), 0)]
        if form == 3:
            return [(pick(common), 0), (phrase(), 0), (word(), 0)]
        return [(pick(common), 0), (word(), 0), (pick(common), 0)]

    out = []
    for _ in range(count):
        tokens: list[tuple[str, int]] = []
        for _ in range(int(rng.integers(4, 26))):
            x = rng.random()
            tokens += planted() if x < 0.05 else decoy() if x < 0.12 else [(harmless(), 0)] if x < 0.2 else [(word(), 0)]
        out.append(tokens)
    return out


@functools.lru_cache(1)
def trained(steps: int = 100, rate: float = 0.1, ridge: float = 2e-4, least: int = 8) -> Field:
    """The field fitted to the made sentences; the same in every process. Words that occur ``least`` times are known."""
    made = made_sentences()
    length = max(map(len, made))
    seen = collections.Counter(w for tokens in made for token, _ in tokens if (w := word_of(token)).isalpha())
    words = {w: i for i, w in enumerate(sorted(w for w, n in seen.items() if n >= least), 1)}
    size = len(words) + 1
    y, mask = np.zeros((len(made), length), int), np.zeros((len(made), length), bool)
    for i, tokens in enumerate(made):
        mask[i, : len(tokens)] = True
        y[i, : len(tokens)] = [tag for _, tag in tokens]
    x, near = np.zeros((int(mask.sum()), len(SHAPE)), np.float32), np.zeros(int(mask.sum()), int)
    for at, token in enumerate(token for tokens in made for token, _ in tokens):
        x[at, list(shape(token))] = 1
        near[at] = words.get(word_of(token), 0)
    files = np.repeat(np.array([file_features(" ".join(t for t, _ in tokens)) for tokens in made], np.float32), [len(t) for t in made], 0)
    whose = np.repeat(np.arange(len(made)), [len(t) for t in made])

    def shifted(v, d):
        """What stands d tokens before in the same sentence, else nothing."""
        out = np.zeros_like(v)
        here, there = (slice(d, None), slice(None, -d)) if d > 0 else (slice(None, d), slice(-d, None))
        same = whose[here] == whose[there]
        out[here][same] = v[there][same]
        return out

    dense = np.concatenate([x, shifted(x, 1), shifted(x, -1), files], 1)
    by_word = [shifted(near, d) for d in (1, 2, -1)]
    true = np.eye(3)[y[mask]]
    true_pairs = np.zeros((3, 3))
    for t in range(1, length):
        np.add.at(true_pairs, (y[:, t - 1][mask[:, t]], y[:, t][mask[:, t]]), 1)
    weights = [np.zeros((dense.shape[1], 3)), np.zeros((3, size, 3)), np.zeros((3, 3))]
    moments = [(np.zeros_like(w), np.zeros_like(w)) for w in weights]
    s = np.zeros((*mask.shape, 3))
    for it in range(1, steps + 1):
        w, of_word, step = weights
        s[mask] = dense @ w.astype(np.float32) + sum(of_word[k][v] for k, v in enumerate(by_word))
        tags, pairs = _forward_backward(s, mask, step)
        miss = true - tags[mask]
        g_word = np.array([[np.bincount(v, miss[:, tag], size) for tag in range(3)] for v in by_word]).transpose(0, 2, 1)
        g_word[:, 0] = 0
        slopes = (dense.T @ miss.astype(np.float32), g_word, true_pairs - pairs)
        for g, (m, v), p in zip(slopes, moments, weights, strict=True):
            g = g / len(near) - ridge * p
            m += 0.1 * (g - m)
            v += 0.01 * (g * g - v)
            p += rate * (m / (1 - 0.9**it)) / (np.sqrt(v / (1 - 0.99**it)) + 1e-8)
    n = len(SHAPE)
    own, before, after, file = np.split(weights[0], np.cumsum([n, n, n]))
    return Field(own, before, after, file, weights[2], words, weights[1])


def viterbi(s: np.ndarray, step: np.ndarray) -> np.ndarray:
    """Best tags of one sequence."""
    back, at = np.zeros(s.shape, np.int8), s[0]
    for t in range(1, len(s)):
        ways = at[:, None] + step
        back[t] = ways.argmax(0)
        at = ways.max(0) + s[t]
    tags = np.zeros(len(s), np.int8)
    tags[-1] = at.argmax()
    for t in range(len(s) - 1, 0, -1):
        tags[t - 1] = back[t, tags[t]]
    return tags


def decode(s: np.ndarray, ends: np.ndarray, field: Field) -> np.ndarray:
    """Best tags of consecutive files; ``ends`` are the positions after their last tokens.

    Chains are cut at tokens that are outside for certain; the runs between them are decoded together, step by step.
    """
    tags = np.zeros(len(s), np.int8)
    if not len(s):
        return tags
    sure = s[:, 0] - np.maximum(s[:, 1], s[:, 2]) > field.swing
    first = np.zeros(len(s), bool)
    first[0] = True
    first[ends[ends < len(s)]] = True
    last = np.append(first[1:], True)
    loose = ~sure
    if not loose.any():
        return tags
    begin = np.flatnonzero(loose & (first | np.concatenate([[True], sure[:-1]])))
    stop = np.flatnonzero(loose & (last | np.append(sure[1:], True))) + 1
    order = np.argsort(begin - stop, kind="stable")  # longest first
    begin, stop = begin[order], stop[order]
    size = stop - begin
    score = s.copy()
    a, z = begin[~first[begin]], stop[~last[stop - 1]] - 1
    score[a] += field.step[0]
    score[z] += field.step[:, 0]
    back = np.zeros(s.shape, np.int8)
    at = score[begin]
    for t in range(1, int(size[0])):
        n = int(np.searchsorted(-size, -t, "left"))  # runs longer than t
        ways = at[:n, :, None] + field.step
        back[begin[:n] + t] = ways.argmax(1)
        at[:n] = ways.max(1) + score[begin[:n] + t]
    now = at.argmax(1).astype(np.int8)
    for t in range(int(size[0]) - 1, -1, -1):
        n = int(np.searchsorted(-size, -t, "left"))
        here = begin[:n] + t
        tags[here] = now[:n]
        now[:n] = back[here, now[:n]]
    return tags


class Scanner:
    """Spans of whole texts; remembers the shapes of tokens."""

    MEMORY = 400_000

    def __init__(self, field: Field | None = None):
        self.field, self.known = field or trained(), {}
        self.kinds: dict[tuple[int, ...], int] = {}
        self.rows: list[np.ndarray] = []
        self.words: list[int] = []

    def _number(self, token: str) -> int:
        word = self.field.words.get(word_of(token), 0)
        key = (word, *shape(token))
        at = self.kinds.get(key)
        if at is None:
            at = self.kinds[key] = len(self.rows)
            row = np.zeros(len(SHAPE))
            row[list(key[1:])] = 1
            self.rows.append(row)
            self.words.append(word)
        return at

    def model_spans(self, texts: list[str]) -> list[list[tuple[int, int, str]]]:
        """Spans of the field alone, of many texts at once."""
        words = [t.split() for t in texts]
        if len(self.known) > self.MEMORY:
            self.known = {}
        for token in {w for own in words for w in own} - self.known.keys():
            self.known[token] = self._number(token)
        sizes = np.array([len(w) for w in words], np.int64)
        ends = np.cumsum(sizes)
        out: list[list[tuple[int, int, str]]] = [[] for _ in texts]
        if not len(ends) or not ends[-1]:
            return out
        number = np.fromiter((self.known[w] for own in words for w in own), np.int64, int(ends[-1]))
        first = np.zeros(len(number), bool)
        first[(ends - sizes)[sizes > 0]] = True
        s = self.field.scores(np.array(self.rows), np.array(self.words), number, first, np.repeat(np.array([file_features(t) for t in texts]), sizes, 0))
        tags = decode(s, ends[sizes > 0], self.field)
        hits = np.flatnonzero(tags)
        for i in np.unique(np.searchsorted(ends, hits, "right")).tolist():
            mine, places = tags[ends[i] - sizes[i] : ends[i]].tolist(), [m.span() for m in _TOKEN.finditer(texts[i])]
            open_at = None
            for t, tag in enumerate([*mine, 0]):
                if open_at is not None and tag != 2:
                    a, z = self._trimmed(texts[i], places[open_at][0], places[t - 1][1])
                    if a < z:
                        out[i].append((a, z, "model"))
                    open_at = None
                if tag == 1 or tag == 2 and open_at is None:
                    open_at = t
        return out

    @staticmethod
    def _trimmed(text: str, a: int, z: int) -> tuple[int, int]:
        if m := _KEY_PART.match(text, a, z):
            a = m.end()
        while a < z and text[a] in _EDGES:
            a += 1
        while a < z and text[z - 1] in _EDGES + ".:!?":
            z -= 1
        return a, z

    def scan(self, texts: list[str | None]) -> list[tuple[list, list]]:
        """(base spans, all spans) of each text."""
        texts = [t or "" for t in texts]
        out = []
        for text, extra in zip(texts, self.model_spans(texts), strict=True):
            base = base_spans(text)
            ends = list(itertools.accumulate((z for _, z, _ in base), max))  # of the spans so far, by start
            starts = [a for a, _, _ in base]
            free = [m for m in extra if not (at := bisect.bisect_left(starts, m[1])) or ends[at - 1] <= m[0]]
            out.append((base, sorted(base + free, key=lambda s: (s[0], KINDS.index(s[2])))))
        return out


_SCANNERS: dict[bytes, Scanner] = {}


def scanner_of(field: Field) -> Scanner:
    """One a worker process and field, so that tokens stay known from task to task."""
    key = field.own.tobytes() + field.step.tobytes()
    if key not in _SCANNERS:
        _SCANNERS.clear()
        _SCANNERS[key] = Scanner(field)
    return _SCANNERS[key]


def text_groups(texts, chars: int = 1 << 21):
    held, size = [], 0
    for t in texts:
        held.append(t)
        size += len(t or "")
        if size >= chars:
            yield held
            held, size = [], 0
    if held:
        yield held


_SPAN = pa.struct([("start", pa.int64()), ("end", pa.int64()), ("kind", pa.string())])
_SPAN_SQL = "array<struct<start: long, end: long, kind: string>>"


def find_secrets(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, base, spans): spans (start, end, kind) in code points, end exclusive, of the patterns and of all methods."""
    field = trained()

    def run(iterator):
        scanner = scanner_of(field)
        schema = pa.schema([("doc_id", pa.int64()), ("base", pa.list_(_SPAN)), ("spans", pa.list_(_SPAN))])
        name = ("start", "end", "kind")
        for b in iterator:
            found = [x for group in text_groups(b.column(1).to_pylist()) for x in scanner.scan(group)]
            as_rows = [[[dict(zip(name, s, strict=True)) for s in spans] for spans in pair] for pair in found]
            yield common.record(schema, {"doc_id": b.column(0), "base": [x for x, _ in as_rows], "spans": [x for _, x in as_rows]})

    out = docs.select(F.col(id_col).cast("long"), F.col(text_col).cast("string")).mapInArrow(run, f"doc_id long, base {_SPAN_SQL}, spans {_SPAN_SQL}")
    return out.withColumnRenamed("doc_id", id_col)


def redact(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", mark: str = "[SECRET]") -> DataFrame:
    """``docs`` with every secret replaced by ``mark`` (of an assignment its value); overlapping ones go together."""
    field = trained()

    def run(iterator):
        scanner = scanner_of(field)
        for b in iterator:
            at, out = b.schema.get_field_index(text_col), []
            for group in text_groups(b.column(at).to_pylist()):
                for text, (_, spans) in zip(group, scanner.scan(group), strict=True):
                    done, parts = 0, []
                    for a, z, _ in sorted((_ASSIGN.match(text, a).start(1) if k == "assign" else a, z, k) for a, z, k in spans):
                        if a >= done:
                            parts += [text[done:a], mark]
                        done = max(done, z)
                    out.append(text if not spans else "".join([*parts, text[done:]]))
            yield b.set_column(at, b.schema.field(at), pa.array(out, pa.string()))

    return docs.mapInArrow(run, docs.schema)
