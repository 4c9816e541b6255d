"""Token counts by finite-state transducers compiled from a BPE vocabulary with word ends.

Two deterministic machines, whose transition tables are filled as texts need them:

* ``MergeMachine`` reads the bytes of one pre-token. A state lists, for every position from which a vocabulary entry
  could still run to the present byte, the entry's trie node, the last token before that position and how many fewer
  tokens there were. A transition emits the change in the number of tokens. It rests on the fact that a token
  sequence is what the merges give exactly if every two neighbours are, so the last token of each prefix is enough.
* ``TokenTransducer`` reads the characters of a text. A state is a place in the split into pre-tokens (between two, after
  an apostrophe that may begin a contraction, in a run of letters or of marks) with the state of the first machine and the byte
  that waits to be known as the last or not. A transition is annotated with the tokens it emits, and a state with those that an end emits.

What a block of a text does is a map from the state before it to the state after it and the tokens between
(``Map``). Maps compose associatively, so those of a long text's blocks are made in tasks of their own and joined by a parallel prefix scan.
"""

from __future__ import annotations

import json
import pickle
import re
import unicodedata
from collections.abc import Iterator
from functools import reduce

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from latentjoin.llm.byte_bpe import _LATER, byte_letters
from latentjoin.llm.shared import map_texts, resident, stored

END = "</w>"


class MergeMachine:
    """Token counts of byte strings under ranked merges; the last symbol carries the word end."""

    def __init__(self, vocab: dict[str, int], merges: list[tuple[str, str]], most_states: int = 150_000):
        self.ranks = {tuple(m): k for k, m in enumerate(merges)}
        self.letters = byte_letters()
        self.most_states = most_states
        reached = {c for c in vocab if len(c.removesuffix(END)) == 1} | {a + b for a, b in self.ranks}
        self.symbols = {t: s for t in reached & vocab.keys() if self.merge(s := self._symbols(t)) == [t]}
        self.inner: list[dict[str, int]] = [{}]  # trie; node 0 is the root
        self.whole: list[str | None] = [None]
        self.last: list[dict[str, str]] = [{}]  # node to the entry that ends the word with this letter
        for t in sorted(self.symbols):  # nodes have the same numbers in all workers
            letters, node = self._letters(t), 0
            for c in letters[:-1]:
                node = self._child(node, c)
            if t.endswith(END):
                self.last[node][letters[-1]] = t
            else:
                self.whole[self._child(node, letters[-1])] = t
        self.pairs: dict[tuple[str | None, str], bool] = {}
        self.reset()

    def reset(self) -> None:
        self.start = ((0, None, 0),)
        self.number = {self.start: 0}
        self.states = [self.start]
        self.steps: list[dict[str, tuple[int, int]]] = [{}]
        self.ends: list[dict[str, int]] = [{}]

    def state_of(self, key: tuple) -> int:
        number = self.number.setdefault(key, len(self.states))
        if number == len(self.states):
            self.states.append(key)
            self.steps.append({})
            self.ends.append({})
        return number

    def _child(self, node: int, c: str) -> int:
        if c not in self.inner[node]:
            self.inner[node][c] = len(self.inner)
            self.inner.append({})
            self.whole.append(None)
            self.last.append({})
        return self.inner[node][c]

    @staticmethod
    def _letters(token: str) -> str:
        return token.removesuffix(END) if token != END else token

    def _symbols(self, token: str) -> list[str]:
        s = list(self._letters(token))
        if token.endswith(END) and token != END:
            s[-1] += END
        return s

    def merge(self, symbols: list[str]) -> list[str]:
        """The merges as they are defined: always the pair of least rank, leftmost first."""
        symbols = list(symbols)
        while len(symbols) > 1:
            rank, at = min((self.ranks.get(p, 1 << 60), k) for k, p in enumerate(zip(symbols, symbols[1:])))
            if rank == 1 << 60:
                break
            symbols[at : at + 2] = [symbols[at] + symbols[at + 1]]
        return symbols

    def _follows(self, before: str | None, token: str) -> bool:
        key = (before, token)
        if key not in self.pairs:
            if len(self.pairs) > 400_000:
                self.pairs.clear()
            self.pairs[key] = before is None or self.merge(self.symbols[before] + self.symbols[token]) == [before, token]
        return self.pairs[key]

    def step(self, state: int, c: str) -> tuple[int, int]:
        """The next state and the tokens emitted (fewer than none where a join makes one token of several)."""
        known = self.steps[state].get(c)
        if known:
            return known
        going = [(n, before, fewer) for node, before, fewer in self.states[state] if (n := self.inner[node].get(c)) is not None]
        before, fewer = next((self.whole[n], f + 1) for n, b, f in going if self.whole[n] and self._follows(b, self.whole[n]))
        after = (*((n, b, f - fewer) for n, b, f in going), (0, before, 0))
        number = self.state_of(after)
        self.steps[state][c] = number, fewer
        return number, fewer

    def finish(self, state: int, c: str) -> int:
        """Tokens emitted by the last letter, which ends the word."""
        known = self.ends[state].get(c)
        if known is None:
            known = next(f + 1 for node, b, f in self.states[state] if (t := self.last[node].get(c)) and self._follows(b, t))
            self.ends[state][c] = known
        return known

    def count(self, data: bytes) -> int:
        """Tokens of one pre-token."""
        state = total = 0
        letters = data.decode("latin-1").translate(_TRANSLATE)
        for c in letters[:-1]:
            step = self.steps[state].get(c) or self.step(state, c)
            state = step[0]
            total += step[1]
        return total + self.finish(state, letters[-1])


_TRANSLATE = dict(enumerate(byte_letters()))
_SPACE, _LETTER, _DIGIT, _OTHER = range(4)
#: What an apostrophe makes a pre-token of, by its first letter.
CONTRACTIONS = {"s": ("",), "t": ("",), "m": ("",), "d": ("",), "r": ("e",), "v": ("e",), "l": ("l",)}
_MARKS = frozenset(".,;:!?)")
_GAPS = re.compile(r"[^\S\x1c-\x1f]+")
_RARE = re.compile(r"[\x1c-\x1f]")
#: Characters between the start of a text and its blocks' tasks: a longer text is parted into blocks of ``BLOCK``.
LONG, BLOCK = 1 << 15, 1 << 13


class TokenTransducer:
    """From characters to numbers of tokens. Keys of states are plain values, the same in all workers; numbers are a worker's own.

    Keys: ``()`` between pre-tokens; ``("'",)`` and ``("'", c)`` after an apostrophe that may begin a contraction; else the kind of the
    run, the merge machine's state and the letter that waits.
    """

    START = 0

    def __init__(self, path: str, most_states: int = 100_000):
        from tokenizers import Tokenizer

        model = json.load(open(path, encoding="utf-8"))["model"]
        self.merges = MergeMachine(model["vocab"], [tuple(m.split(" ") if isinstance(m, str) else m) for m in model["merges"]])
        self.library = library = Tokenizer.from_file(path)
        self.pieces = library.pre_tokenizer.pre_tokenize_str
        self.specials = [t.content for t in library.get_added_tokens_decoder().values() if t.content]
        self.special = re.compile("|".join(re.escape(t) for t in sorted(self.specials, key=len, reverse=True))) if self.specials else None
        self.classes: dict[str, int] = {}
        self.memo: dict[str, int] = {}
        self.words: dict[str, int] = {}
        self.most_states = most_states
        self.reset()

    def reset(self) -> None:
        """Forget all tables."""
        self.merges.reset()
        self.keys: list[tuple] = [()]
        self.number: dict[tuple, int] = {(): 0}
        self.delta: list[dict[str, tuple[int, int]]] = [{}]
        self.ends: list[int | None] = [0]

    def tidy(self) -> None:
        """Between texts: start anew where the tables have grown beyond their bound."""
        if len(self.keys) > self.most_states or len(self.merges.states) > self.merges.most_states:
            self.reset()
        for kept, most in ((self.memo, 500_000), (self.words, 400_000)):
            if len(kept) > most:
                kept.clear()

    def state_of(self, key: tuple) -> int:
        if key not in self.number:
            self.number[key] = len(self.keys)
            self.keys.append(key)
            self.delta.append({})
            self.ends.append(None)
        return self.number[key]

    def kind(self, c: str) -> int:
        """Class of a character, as the library's own pattern treats it."""
        known = self.classes.get(c)
        if known is None:
            if not self.pieces(c):
                known = _SPACE
            elif len(self.pieces("a" + c)) == 1:
                known = _LETTER
            else:
                known = _DIGIT if len(self.pieces(c + c)) == 2 else _OTHER
            self.classes[c] = known
        return known

    def word(self, word: str) -> int:
        """Tokens of one pre-token."""
        known = self.words.get(word)
        if known is None:
            known = self.words[word] = self.merges.count(word.encode("utf-8", "surrogatepass"))
        return known

    def _feed(self, kind: int, inner: tuple, waiting: str, c: str) -> tuple[tuple, int]:
        """A run goes on with ``c``: all letters but its last are known not to end the word."""
        letters = waiting + c.encode("utf-8", "surrogatepass").decode("latin-1").translate(_TRANSLATE)
        state, emitted = self.merges.state_of(inner), 0
        for x in letters[:-1]:
            state, n = self.merges.step(state, x)
            emitted += n
        return (kind, self.merges.states[state], letters[-1]), emitted

    def _after(self, key: tuple, c: str) -> tuple[tuple, int]:
        kind = self.kind(c)
        if not key:
            if kind == _SPACE:
                return (), 0
            if kind == _DIGIT:
                return (), self.word(c)
            return (("'",), 0) if c == "'" else self._feed(kind, self.merges.start, "", c)
        if key[0] == "'":
            if len(key) == 1 and "" in CONTRACTIONS.get(c, ()):
                return (), self.word("'" + c)
            if len(key) == 1 and c in CONTRACTIONS:
                return ("'", c), 0
            if len(key) == 1 and kind == _OTHER:
                return self._feed(_OTHER, self.merges.start, "'", c)
            if len(key) == 2 and c in CONTRACTIONS[key[1]]:
                return (), self.word("'" + key[1] + c)
            after, emitted = (), self.word("'")
            for x in (*key[1:], c):
                after, n = self._after(after, x)
                emitted += n
            return after, emitted
        if kind == key[0]:
            return self._feed(*key, c)
        after, emitted = self._after((), c)
        return after, emitted + self.final(self.state_of(key))

    def step(self, state: int, c: str) -> tuple[int, int]:
        """The transition by a normalised character: the next state, and the tokens emitted (fewer than none where a join makes one of several)."""
        key, emitted = self._after(self.keys[state], c)
        known = self.delta[state][c] = self.state_of(key), emitted
        return known

    def final(self, state: int) -> int:
        """Tokens that an end emits here."""
        known = self.ends[state]
        if known is None:
            key = self.keys[state]
            if key[0] == "'":
                known = self.word("'") + (self.word(key[1]) if len(key) == 2 else 0)
            else:
                known = self.merges.finish(self.merges.state_of(key[1]), key[2])
            self.ends[state] = known
        return known

    def read(self, characters: str, state: int = START) -> tuple[int, int]:
        delta, total = self.delta, 0
        for c in characters:
            known = delta[state].get(c) or self.step(state, c)
            state = known[0]
            total += known[1]
        return state, total

    def normal(self, run: str) -> str:
        """Composed and in lower case, letter by letter (no rule for a letter at the end of a word)."""
        if run.isascii():
            return run.lower()
        if _LATER.search(run) and any(unicodedata.category(c) == "Cn" for c in run):  # newer than Python's tables
            return self.library.normalizer.normalize_str(run)
        run = unicodedata.normalize("NFC", run)
        return run.lower() if "Σ" not in run else "".join([c.lower() for c in run])

    def run(self, run: str) -> int:
        """Tokens of a run between two gaps, kept as one transition. Plain letters, and one plain mark behind them, are runs of one kind each."""
        known = self.memo.get(run)
        if known is None:
            word = self.normal(run)
            if plain := word.isascii():
                if word.isalpha():
                    known = self.word(word)
                elif plain := word[:-1].isalpha() and word[-1] in _MARKS:
                    known = self.word(word[:-1]) + self.word(word[-1])
            if not plain:
                state, n = self.read(word)
                known = n + self.final(state)
            self.memo[run] = known
        return known

    def _between(self, text: str, state: int) -> tuple[int, int]:
        """Reads a text without special strings: runs between gaps are single transitions, the first and last letter by letter."""
        if not text:
            return state, 0
        runs, total = [r for r in (_GAPS.split(text) if _RARE.search(text) else text.split()) if r], 0
        gap = lambda c: c.isspace() and c not in "\x1c\x1d\x1e\x1f"
        if state != self.START:
            if gap(text[0]) or not runs:
                total = self.final(state)
            else:
                state, total = self.read(self.normal(runs.pop(0)), state)
                if not runs and not gap(text[-1]):
                    return state, total
                total += self.final(state)
        last = runs.pop() if runs and not gap(text[-1]) else ""
        try:
            total += sum([self.memo[r] for r in runs])
        except KeyError:
            total += sum([self.run(r) for r in runs])
        state, n = self.read(self.normal(last)) if last else (self.START, 0)
        return state, total + n

    def holds_special(self, text: str) -> bool:
        return any(s in text for s in self.specials)

    def read_block(self, text: str, state: int = START) -> tuple[int, int]:
        """From a state through a block of raw text; a special string ends what is before it, emits one token and starts anew."""
        if not self.holds_special(text):
            return self._between(text, state)
        total, at = 0, 0
        for m in self.special.finditer(text):
            state, n = self._between(text[at : m.start()], state)
            total += n + self.final(state) + 1
            state, at = self.START, m.end()
        state, n = self._between(text[at:], state)
        return state, total + n

    def count(self, text: str | None) -> int:
        """Tokens of a whole text; 0 for null."""
        if not text:
            return 0
        self.tidy()
        state, n = self.read_block(text)
        return n + self.final(state)


def _joins(c: str) -> bool:
    """May compose with the character before it: marks, Hangul vowels and ends, and what is newer than Python's tables."""
    return c >= "\u0300" and (unicodedata.category(c) in ("Mn", "Mc", "Me", "Cn") or "\u1160" <= c <= "\u11ff")


def blocks(text: str, machine: TokenTransducer, size: int = BLOCK, back: int = 256) -> list[tuple[str, str]]:
    """Consecutive blocks of about ``size`` characters, each with the up to ``back`` characters before it.

    A cut lies anywhere, inside words too, but not within a special string nor before a character that composes with the one before.
    """
    spans = [m.span() for m in machine.special.finditer(text)] if machine.holds_special(text) else []
    cuts, at, near = [0], size, 0
    while at < len(text):
        while near < len(spans) and spans[near][1] <= at:
            near += 1
        if near < len(spans) and spans[near][0] < at:
            at = spans[near][1]
        elif _joins(text[at]):
            at += 1
        else:
            cuts.append(at)
            at += size
    return [(text[max(0, a - back) : a], text[a:b]) for a, b in zip(cuts, [*cuts[1:], len(text)], strict=True)]


class Map(dict):
    """From keys of states before a block to (key of the state after it, tokens): explicit, on the states that may come before."""

    @staticmethod
    def of(before: str, block: str, machine: TokenTransducer) -> Map:
        """On the start, and on the state that what stands before the block leads to: that of the last gap in it decides, if there is one."""
        machine.tidy()
        gaps = [m.end() for m in _GAPS.finditer(before)]
        guess, _ = machine.read_block(before[gaps[-1] :] if gaps else before)
        out = Map()
        for entry in {TokenTransducer.START, guess}:
            state, n = machine.read_block(block, entry)
            out[machine.keys[entry]] = machine.keys[state], n
        return out

    def then(self, after: Map) -> Map:
        """Both blocks one after the other, on the states for which both maps are known."""
        return Map({q: (after[s][0], n + after[s][1]) for q, (s, n) in self.items() if s in after})


def prefix_scan(maps: list[Map]) -> list[Map]:
    """The map of each prefix, in as many rounds as the number of maps has digits; all joins of a round are independent."""
    step = 1
    while step < len(maps):
        maps = maps[:step] + [maps[k - step].then(maps[k]) for k in range(step, len(maps))]
        step *= 2
    return maps


def shared_machine(path: str) -> TokenTransducer:
    return resident(__name__, path, lambda: TokenTransducer(path))


def block_offsets(df: DataFrame, path: str, text_col: str = "text", block: int = BLOCK) -> DataFrame:
    """``sha, k, before, tokens`` for each distinct text and each block of it: tokens emitted before the block's end, and at the end of the text if it is the last.

    Blocks of a text are dealt over tasks by hash, each makes its map, and a prefix scan over a text's maps (a few states
    each, whatever the block holds) gives the counts. ``tokens`` is null where a block without any gap was entered in
    another state than foreseen: ``token_counts`` reads such a text in one piece. Null texts have no blocks.
    """
    rows = df.select(F.sha2(F.col(text_col), 256).alias("sha"), F.col(text_col).alias("text")).where("text is not null")

    def part(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machine = shared_machine(path)
        for batch in batches:
            for sha, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                found = blocks(text.as_py(), machine, block)
                for at in range(0, len(found), 256):
                    some = found[at : at + 256]
                    yield pa.RecordBatch.from_pydict({"sha": [sha] * len(some), "k": list(range(at, at + len(some))), "back": [a for a, _ in some], "block": [b for _, b in some]})

    def maps(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machine = shared_machine(path)
        for batch in batches:
            made, ends = [], []
            for before, text in zip(batch.column("back"), batch.column("block"), strict=True):
                one = Map.of(before.as_py(), text.as_py(), machine)
                made.append(pickle.dumps(dict(one)))
                ends.append(pickle.dumps({s: machine.final(machine.state_of(s)) for s, _ in one.values()}))
            yield pa.RecordBatch.from_arrays([batch.column("sha"), batch.column("k"), pa.array(made, pa.binary()), pa.array(ends, pa.binary())], ["sha", "k", "map", "ends"])

    out = pa.schema([("sha", pa.string()), ("k", pa.int64()), ("before", pa.int64()), ("tokens", pa.int64())])

    def scan(table: pa.Table) -> pa.Table:
        table = table.sort_by("k")
        prefixes = [p.get(()) for p in prefix_scan([Map(pickle.loads(m)) for m in table["map"].to_pylist()])]
        counts = [None if p is None else p[1] for p in prefixes]
        if counts and counts[-1] is not None:
            counts[-1] += pickle.loads(table["ends"][len(counts) - 1].as_py())[prefixes[-1][0]]
        return pa.table([table["sha"].cast(pa.string()), table["k"].cast(pa.int64()), pa.array([0, *counts[:-1]], pa.int64()), pa.array(counts, pa.int64())], schema=out)

    parts = rows.mapInArrow(part, "sha string, k long, back string, block string").dropDuplicates(["sha", "k"])  # equal texts once, blocks by hash
    return parts.mapInArrow(maps, "sha string, k long, map binary, ends binary").groupBy("sha").applyInArrow(scan, "sha string, k long, before long, tokens long")


def token_counts(df: DataFrame, path: str, limit: int = 2048, id_col: str = "doc_id", text_col: str = "text", long: int = LONG, block: int = BLOCK) -> DataFrame:
    """The id column, ``n_bytes`` (UTF-8), ``n_tokens`` and ``over_limit``.

    Texts of up to ``long`` characters are read from the start in one map-only pass; longer ones in blocks over many
    tasks (``block_offsets``). Null texts count as empty: 0 and 0. Rows are counted one by one, so repeated rows repeat and
    there are no ties; an empty table gives none. ``df`` may hold other columns of any name.
    """
    fields = [T.StructField("n_bytes", T.LongType()), T.StructField("n_tokens", T.LongType())]

    def make():
        machine = shared_machine(path)
        return lambda texts: {"n_bytes": pc.fill_null(pc.binary_length(texts), 0).to_pylist(), "n_tokens": [machine.count(t) for t in texts.to_pylist()]}

    size = F.length(text_col)
    short = map_texts(df.where(size.isNull() | (size <= long)), id_col, text_col, fields, make)
    far = df.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text")).where(F.length("_text") > long)
    ends = block_offsets(far, path, "_text", block).groupBy("sha").agg(F.max_by("tokens", "k").alias("n_tokens"))
    ends = stored(ends, "counts")
    known = ends.where("n_tokens is not null")
    sized = far.select("_id", F.octet_length("_text").cast("long").alias("n_bytes"), F.sha2("_text", 256).alias("sha"))
    parts = [short, sized.join(known, "sha").select(F.col("_id").alias(id_col), "n_bytes", "n_tokens")]
    if ends.where("n_tokens is null").limit(1).count():
        rest = far.withColumn("sha", F.sha2("_text", 256)).join(ends.where("n_tokens is null"), "sha", "left_semi")
        parts.append(map_texts(rest.select(F.col("_id").alias(id_col), F.col("_text").alias(text_col)), id_col, text_col, fields, make))
    return reduce(DataFrame.unionByName, parts).withColumn("over_limit", F.col("n_tokens") > limit)
