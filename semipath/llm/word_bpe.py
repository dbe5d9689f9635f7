"""Exact BPE of words by dynamic programming over prefixes, and the text codec around it.

For every prefix of a word there is exactly one token that the merge procedure leaves last. A suffix
automaton over the vocabulary lists the tokens that end at each position; a token is the one sought
if the token stored for the prefix before it is compatible with it, that is, if merging both spelled
out gives just this pair. Back-pointers from the whole word then spell its ids.

Texts are cut into words as the vocabulary file prescribes. Characters up to U+017F take Arrow's
compiled patterns; for any other text the library's own normaliser and pre-tokeniser cut the words.
The distinct words of a piece of a batch are encoded in sorted order, so that words with a common
beginning share the prefixes of it. A worker keeps the words it has encoded as columns, the steps
of the automaton and the compatibilities met; all three tables are bounded and start anew when full.
"""

from __future__ import annotations

import gc
import json
import re
import unicodedata
from array import array

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: End-of-word mark and white space of the word vocabulary.
END = "</w>"
SPACE = "\t\n\x0b\x0c\r \x85\xa0"
#: Entries that the tables of steps and compatibilities hold at most, and bytes of the table of words.
MOST_REMEMBERED = 400_000
MOST_BYTES = 32 << 20


def byte_letters() -> list[str]:
    """The printable stand-in of every byte in byte-level vocabularies."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    others = iter(range(256, 512))
    return [chr(b) if b in plain else chr(next(others)) for b in range(256)]


class SuffixAutomaton:
    """The least automaton of all substrings of the tokens, as flat arrays.

    A state stands for substrings that end at the same places of the tokens; ``length`` is its longest
    one and ``link`` the state of the next shorter class. A token is the longest string of its state,
    so the tokens that end a match are the tokens along the links. Steps lie sorted by state and symbol.
    """

    def __init__(self, keys: np.ndarray, to: np.ndarray, link: array, length: array, token: array):
        self.keys, self.to, self.link, self.length, self.token = keys, to, link, length, token

    @classmethod
    def of(cls, spelled: list[tuple[int, ...]]) -> SuffixAutomaton:
        after: list[dict[int, int]] = [{}]
        link, length = array("i", [-1]), array("i", [0])
        token = {}

        def split(p: int, s: int, q: int) -> int:
            """A new state for the strings of q that are no longer than those of p extended by s."""
            made = len(after)
            after.append(dict(after[q]))
            link.append(link[q])
            length.append(length[p] + 1)
            link[q] = made
            while p >= 0 and after[p].get(s) == q:
                after[p][s] = made
                p = link[p]
            return made

        for number, symbols in enumerate(spelled):
            at = 0
            for s in symbols:
                q = after[at].get(s)
                if q is not None:
                    at = q if length[q] == length[at] + 1 else split(at, s, q)
                    continue
                new, p = len(after), at
                after.append({})
                link.append(0)
                length.append(length[at] + 1)
                while p >= 0 and s not in after[p]:
                    after[p][s] = new
                    p = link[p]
                if p >= 0:
                    q = after[p][s]
                    link[new] = q if length[q] == length[p] + 1 else split(p, s, q)
                at = new
            if symbols:
                token[at] = number
        n = sum(map(len, after))
        keys = np.fromiter((state << 9 | s for state, steps in enumerate(after) for s in sorted(steps)), np.int64, n)
        to = np.fromiter((steps[s] for steps in after for s in sorted(steps)), np.int32, n)
        return cls(keys, to, link, length, array("i", (token.get(state, -1) for state in range(len(after)))))

    def __reduce__(self):
        return SuffixAutomaton, (self.keys, self.to, self.link, self.length, self.token)

    def step(self, state: int, matched: int, symbol: int) -> tuple[int, int]:
        """The next state and how long the match is there."""
        while True:
            sought = state << 9 | symbol
            at = int(np.searchsorted(self.keys, sought))
            if at < len(self.keys) and self.keys[at] == sought:
                return int(self.to[at]), matched + 1
            state = self.link[state]
            if state < 0:
                raise ValueError(f"no token holds symbol {symbol}")
            matched = self.length[state]

    def endings(self, state: int, matched: int) -> list[tuple[int, int]]:
        """Tokens that end a match, longest first, with their lengths; the state's own only if all of it is matched."""
        found = []
        at = state if matched == self.length[state] else self.link[state]
        while at > 0:
            if self.token[at] >= 0:
                found.append((self.token[at], self.length[at]))
            at = self.link[at]
        return found


class PrefixEncoder:
    """Ids of words by the last token of each of their prefixes."""

    def __init__(self, vocab: dict[str, int], merges: list, automaton: SuffixAutomaton | None = None):
        letters = byte_letters()
        self.plain = {c: b for b, c in enumerate(letters)}
        names = {i: t for t, i in vocab.items()}
        n = 1 + max(vocab.values())
        self.parts: list[tuple[int, int] | None] = [None] * n
        self.rank = [-1] * n  # when a token comes to be; letters are there from the start
        self.joined: dict[tuple[int, int], int] = {}
        for rank, pair in enumerate(merges):
            a, b = pair if isinstance(pair, (list, tuple)) else pair.split(" ")
            left, right, made = vocab[a], vocab[b], vocab[a + b]
            self.joined[left, right] = rank
            if self.parts[made] is None:
                self.parts[made], self.rank[made] = (left, right), rank
        spelled = [self.spell(names.get(i, "")) for i in range(n)]
        spelled = [s if len(s) == 1 or p else () for s, p in zip(spelled, self.parts)]  # what no merge makes is never met
        self.length = [len(s) for s in spelled]
        self.automaton = automaton or SuffixAutomaton.of(spelled)
        self.steps: dict[int, tuple[int, list[tuple[int, int]]]] = {}
        self.fits: dict[int, bool] = {}

    def spell(self, token: str) -> tuple[int, ...]:
        """Symbols of a token: bytes, the one at a word's end raised by 256."""
        ends = token.endswith(END) and len(token) > len(END)
        body = token[: -len(END)] if ends else token
        if not all(c in self.plain for c in body):
            return ()
        symbols = [self.plain[c] for c in body]
        if ends:
            symbols[-1] += 256
        return tuple(symbols)

    def compatible(self, left: int, right: int) -> bool:
        """Whether no merge would cross the border between two tokens.

        The merges inside both are undone from the latest back. While a pair of neighbours at the
        border stands, any merge of it that would come before the undoing point crosses.
        """
        until, limit_left = len(self.joined), True
        a, b = left, right
        while True:
            hit = self.joined.get((a, b))
            if hit is not None and (hit < until or (hit == until and not limit_left)):
                known = False
                break
            ra, rb = self.rank[a], self.rank[b]
            if ra < 0 and rb < 0:
                known = True
                break
            if ra > rb:  # equal ranks apply from the left, so the right one is undone first
                until, limit_left, a = ra, True, self.parts[a][1]
            else:
                until, limit_left, b = rb, False, self.parts[b][0]
        if len(self.fits) >= MOST_REMEMBERED:
            self.fits.clear()
        self.fits[left << 32 | right] = known
        return known

    def step(self, key: int) -> tuple[int, list[tuple[int, int]]]:
        """From a match (state and length) and a symbol: the next match, and the tokens that end it."""
        match, symbol = key >> 9, key & 511
        state, matched = self.automaton.step(match >> 20, match & 0xFFFFF, symbol)
        if len(self.steps) >= MOST_REMEMBERED:
            self.steps.clear()
        found = self.steps[key] = state << 20 | matched, self.automaton.endings(state, matched)
        return found

    def encode_sorted(self, words: list[bytes]) -> tuple[list[int], list[int]]:
        """Ids of words in sorted order, end to end, and how many each has."""
        steps, fits, tokens_of = self.steps, self.fits, self.length
        flat: list[int] = []
        counts: list[int] = []
        match, last = [0], [-1]  # by length of the prefix of the word before
        before, held = b"", 0
        for word in words:
            n = len(word)
            end, most = 0, min(held, n - 1)
            while end < most and word[end] == before[end]:
                end += 1
            del match[end + 1 :], last[end + 1 :]
            at = match[end]
            for symbol in (*word[end:-1], word[-1] + 256):
                end += 1
                key = at << 9 | symbol
                at, ending = steps.get(key) or self.step(key)
                for token, length in ending:
                    if length == end:
                        break
                    left = last[end - length]
                    fit = fits.get(left << 32 | token)
                    if fit or (fit is None and self.compatible(left, token)):
                        break
                else:
                    raise ValueError(f"no token ends the prefix of {end} symbols")
                last.append(token)
                match.append(at)
            so_far = len(flat)
            while end:
                token = last[end]
                flat.append(token)
                end -= tokens_of[token]
            flat[so_far:] = flat[: so_far - 1 if so_far else None : -1]
            counts.append(len(flat) - so_far)
            before, held = word, n - 1  # the last symbol is marked, so its prefix is not one of others
        return flat, counts


class KnownWords:
    """Ids of distinct chunks as columns (some 45 bytes a word), kept from piece to piece and from task to task."""

    def __init__(self):
        self.words = pa.array([], pa.string())
        self.starts, self.sizes, self.flat = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.uint32)

    @property
    def nbytes(self) -> int:
        return self.words.nbytes + self.starts.nbytes + self.sizes.nbytes + self.flat.nbytes

    def look(self, chunks: pa.Array, make) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(ids end to end, begin, number) of distinct chunks; ``make`` gives those of chunks not held yet, which then are."""
        at = pc.fill_null(pc.index_in(chunks, value_set=self.words), -1).to_numpy()
        fresh = np.flatnonzero(at < 0)
        if len(fresh):
            new = chunks.take(pa.array(fresh))
            flat, starts, sizes = make(new.to_pylist())
            at = at.copy()
            at[fresh] = len(self.words) + np.arange(len(fresh))
            self.words = pa.concat_arrays([self.words, new])
            self.starts = np.concatenate([self.starts, starts + len(self.flat)])
            self.sizes = np.concatenate([self.sizes, sizes])
            self.flat = np.concatenate([self.flat, flat])
        found = self.flat, self.starts[at], self.sizes[at]
        if self.nbytes > MOST_BYTES:
            self.__init__()
        return found


class WordCodec:
    """Whole texts to ids and back for a word vocabulary file, by either encoder of words.

    ``engine="prefix"`` encodes words by the dynamic programme, ``"library"`` texts by the tokenizers library.
    """

    def __init__(self, path: str, engine: str = "prefix", automaton: SuffixAutomaton | None = None):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.path = path
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.cuts = re.compile("(" + "|".join(map(re.escape, self.special)) + ")") if self.special else None
        self.names = {i: t for t, i in spec["model"]["vocab"].items()} | {i: t for t, i in self.special.items()}
        self.name_column = pa.array([self.names.get(i) for i in range(1 + max(self.names))])
        self.number_column = pa.array([str(i) for i in range(1 + max(self.names))])
        self.prefix = PrefixEncoder(spec["model"]["vocab"], spec["model"]["merges"], automaton) if engine == "prefix" else None
        self.known = KnownWords()
        low = [chr(c) for c in range(0x180)]
        group = lambda kind: "".join(re.escape(c) for c in low if unicodedata.category(c)[0] == kind)
        letter, number = group("L"), group("N")
        other = f"[^{letter}{number}{re.escape(SPACE)}]"
        self.words = re.compile(f"'s|'t|'re|'ve|'m|'ll|'d|[{letter}]+|[{number}]|{other}+")
        #: Texts of these characters only are in normal form and in reach of the patterns here.
        self.simple = re.compile("[\x00-\x1b -\u012f\u0131-\u017f]*")
        self.not_simple = "[^\x00-\x1b -\u012f\u0131-\u017f]|'|<\\|"
        self.marks = "([^\\pL\\pN\\t\\n\\x0b\\x0c\\r \\x{85}\\x{a0}]+)"

    @property
    def library(self):
        """The library's tokenizer, loaded for texts or engines that need it."""
        if not hasattr(self, "_library"):
            from tokenizers import Tokenizer

            self._library = Tokenizer.from_file(self.path)
            self._library.no_padding()
            self._library.no_truncation()
        return self._library

    def plain_words(self, text: str) -> list[str]:
        if self.simple.fullmatch(text):
            return self.words.findall(text.lower())
        spelled = self.library.pre_tokenizer.pre_tokenize_str(self.library.normalizer.normalize_str(text))
        return [bytes(self.letter_bytes[c] for c in w).decode("utf-8") for w, _ in spelled]

    @property
    def letter_bytes(self) -> dict[str, int]:
        if not hasattr(self, "_letter_bytes"):
            self._letter_bytes = {c: b for b, c in enumerate(byte_letters())}
        return self._letter_bytes

    def cut(self, text: str) -> list[str]:
        """Words of a text in order, special tokens among them (no word is spelled as one)."""
        if self.cuts is None or "<|" not in text:
            return self.plain_words(text)
        words = []
        for part in self.cuts.split(text):
            words += [part] if part in self.special else self.plain_words(part) if part else []
        return words

    def chunks(self, texts: pa.Array) -> tuple[pa.Array, np.ndarray]:
        """Chunks of simple texts without apostrophes, and where each text's begin.

        There no word crosses white space or joins letters and marks, so texts part at both.
        """
        lists = pc.utf8_split_whitespace(pc.replace_substring_regex(pc.utf8_lower(texts), self.marks, " \\1 "))
        return lists.flatten(), np.concatenate([[0], np.cumsum(pc.list_value_length(lists).to_numpy(zero_copy_only=False))]).astype(np.int64)

    def chunk_table(self, distinct: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Ids of distinct chunks end to end, where each chunk's begin, and how many it has."""
        words: list[bytes] = []
        many: dict[int, list[bytes]] = {}  # chunks of several words, as those with digits
        owner: list[int] = []
        special: dict[int, int] = {}
        for k, chunk in enumerate(distinct):
            if chunk.isalpha():
                owner.append(k)
                words.append(chunk.encode("utf-8"))
            elif chunk in self.special:
                special[k] = self.special[chunk]
            elif chunk:
                parts = self.words.findall(chunk) if self.simple.fullmatch(chunk) else [chunk]
                if len(parts) == 1:
                    owner.append(k)
                    words.append(chunk.encode("utf-8"))
                else:
                    many[k] = [p.encode("utf-8") for p in parts]
        order = sorted(range(len(words)), key=words.__getitem__)
        flat, counts = self.prefix.encode_sorted([words[j] for j in order])
        starts, sizes = np.zeros(len(distinct), np.int64), np.zeros(len(distinct), np.int64)
        at = np.array(owner, np.int64)[order] if order else np.zeros(0, np.int64)
        sizes[at] = counts
        starts[at] = np.concatenate([[0], np.cumsum(counts)])[:-1]
        single: dict[bytes, list[int]] = {}
        for k, parts in many.items():
            starts[k] = len(flat)
            for p in parts:
                if p not in single:
                    single[p] = self.prefix.encode_sorted([p])[0]
                flat += single[p]
            sizes[k] = len(flat) - starts[k]
        for k, i in special.items():
            starts[k], sizes[k] = len(flat), 1
            flat.append(i)
        return np.array(flat, np.uint32), starts, sizes

    def gather(self, chunks: pa.Array, begins: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        coded = chunks.dictionary_encode()
        code = coded.indices.to_numpy()
        flat, starts, sizes = self.known.look(coded.dictionary, self.chunk_table)
        n = sizes[code]
        ends = np.concatenate([[0], np.cumsum(n)])
        return flat[np.repeat(starts[code] - ends[:-1], n) + np.arange(ends[-1])], ends[begins]

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of a column of texts end to end as unsigned 32-bit integers, and where each text's begin (and the last ends)."""
        texts = pc.fill_null(texts, "")
        if self.prefix is None:
            found = [e.ids for e in self.library.encode_batch(texts.to_pylist(), add_special_tokens=False)]
            return np.array([i for ids in found for i in ids], np.uint32), np.concatenate([[0], np.cumsum([len(ids) for ids in found])]).astype(np.int64)
        hard = pc.match_substring_regex(texts, self.not_simple).to_numpy(zero_copy_only=False).astype(bool)
        ids, begins = self.gather(*self.chunks(texts.filter(pa.array(~hard))))
        if not hard.any():
            return ids, begins
        words = [self.cut(t) for t in texts.filter(pa.array(hard)).to_pylist()]
        more, more_begins = self.gather(pa.array([w for ws in words for w in ws], pa.string()), np.concatenate([[0], np.cumsum([len(w) for w in words])]).astype(np.int64))
        from_easy, from_hard = iter(range(len(begins) - 1)), iter(range(len(more_begins) - 1))
        parts = [more[more_begins[k := next(from_hard)] : more_begins[k + 1]] if h else ids[begins[k := next(from_easy)] : begins[k + 1]] for h in hard]
        return np.concatenate(parts), np.concatenate([[0], np.cumsum([len(p) for p in parts])]).astype(np.int64)

    def spelled(self, column: pa.Array, ids: np.ndarray, begins: np.ndarray) -> pa.Array:
        """One string a text: the column's entries at its ids, joined by one space."""
        return pc.binary_join(pa.ListArray.from_arrays(pa.array(begins.astype(np.int32)), column.take(pa.array(ids))), " ")

    def printed(self, ids: np.ndarray, begins: np.ndarray) -> pa.Array:
        """Decimal ids of each text joined by one space."""
        return self.spelled(self.number_column, ids, begins)

    def decode(self, ids: np.ndarray, begins: np.ndarray) -> pa.Array:
        """As the library does without a decoder: names of known ids joined by one space."""
        if len(ids) and not (known := (ids >= 0) & (ids < len(self.name_column)) & np.isin(ids, self.name_ids)).all():
            kept = np.concatenate([[0], np.cumsum(known)])
            ids, begins = ids[known], kept[begins]
        return self.spelled(self.name_column, ids, begins)

    @property
    def name_ids(self) -> np.ndarray:
        if not hasattr(self, "_name_ids"):
            self._name_ids = np.array(sorted(self.names), np.int64)
        return self._name_ids


_automata: dict[str, SuffixAutomaton] = {}


def send_automaton(spark, path: str, engine: str = "prefix"):
    """Build the automaton once and broadcast its arrays: their size follows from the vocabulary alone (some 15 MB)."""
    if engine != "prefix":
        return None
    if path not in _automata:
        _automata[path] = WordCodec(path).prefix.automaton
    return spark.sparkContext.broadcast(_automata[path])


_codecs: dict[tuple[str, str], WordCodec] = {}


def codec(path: str, engine: str = "prefix", sent=None) -> WordCodec:
    """One codec a worker process."""
    if (path, engine) not in _codecs:
        _codecs[path, engine] = WordCodec(path, engine, sent.value if sent is not None else None)
        gc.freeze()  # its tables are for good; collections need not walk them again
    return _codecs[path, engine]
