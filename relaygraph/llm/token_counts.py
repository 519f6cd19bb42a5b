"""Token counts by a compiled finite-state transducer.

A BPE vocabulary is turned into a deterministic transducer over characters.  A state stands for everything that
later tokens can depend on: the longest suffix of the text read so far that starts some piece, the last token of the
encoding at each position in that suffix, and the token counts at those positions relative to the newest one.
Every transition carries the change of the token count.  States and transitions are derived when first met and kept.

Why the last tokens suffice: a token sequence is the greedy merge result of its text if and only if each pair of
neighbours is the merge result of its own two tokens, so the encoding of a prefix is the encoding of a shorter prefix
plus one token that is compatible with that one's last token.

White space starts a new piece, so the transducer returns to its start state there.  The state map of a chunk of text
is therefore known from three parts: the text before the first such boundary, the count inside, the text after the
last.  Maps compose associatively (``ChunkMap.then``), so texts over ``chunk`` characters are cut into chunks whose maps
are composed by a prefix scan in logarithmically many rounds (``scan_counts``); the last prefix gives the count.

Defined results: null text counts as empty (0 bytes, 0 tokens); empty text 0 tokens; every input row gives one row.
"""

from __future__ import annotations

import re
from dataclasses import dataclass
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame

from .common import Cache, texts_of

SPACE = "▁"
LIMIT = 4096


class BpeTransducer:
    """Lazily built deterministic transducer of a scored BPE vocabulary with byte fallback."""

    def __init__(self, scores: dict[str, float], max_states: int = 400_000):
        self.scores, self.max_states = scores, max_states
        self.prefixes = {p[:i] for p in scores for i in range(1, len(p))}
        #: Characters side by side in some piece; between others no merge can cross, as in front of a text.
        self.joins = {p[i : i + 2] for p in scores for i in range(len(p) - 1)}
        #: No piece has white space after another character: then white space always starts a piece.
        self.resets = not any(SPACE in p.lstrip(SPACE) for p in scores)
        self.valid = Cache(lambda pair: self._merged(pair[0] + pair[1]) == [x for x in pair if x], 2_000_000)
        self._restart()

    def _restart(self) -> None:
        start = ("", ("",), (0,))
        self.ids, self.states, self.table = {start: 0}, [start], [{}]

    def _merged(self, text: str) -> list[str]:
        """Greedy merges, best score first and leftmost among equals."""
        parts = list(text)
        while True:
            best = max(((s, -i) for i in range(len(parts) - 1) if (s := self.scores.get(parts[i] + parts[i + 1])) is not None), default=None)
            if best is None:
                return parts
            i = -best[1]
            parts[i : i + 2] = [parts[i] + parts[i + 1]]

    def derive(self, state: int, char: str) -> tuple[int, int]:
        """The transition from ``state`` by ``char``: (next state, change of the token count)."""
        suffix, lasts, counts = self.states[state]
        if char not in self.scores:  # one token a byte, and no merge crosses it
            made = (0, len(char.encode()))
        elif state and suffix and suffix[-1] + char not in self.joins:
            made = self.table[0].get(char) or self.derive(0, char)
        else:
            text = suffix + char
            at = next(i for i in range(len(text)) if text[i:] in self.scores and self.valid[lasts[i], text[i:]])
            count = counts[at] + 1
            keep = next((i for i in range(len(text)) if text[i:] in self.prefixes), len(text))
            #: A later token can begin only where the rest starts some piece; the other positions don't matter.
            live = [text[i:] in self.prefixes for i in range(keep, len(text))]
            lasts = [x if y else "" for x, y in zip(lasts[keep:], live, strict=True)]
            counts = [x - count if y else 0 for x, y in zip(counts[keep:], live, strict=True)]
            new = (text[keep:], (*lasts, text[at:]), (*counts, 0))
            if (to := self.ids.get(new)) is None:
                to = self.ids[new] = len(self.states)
                self.states.append(new)
                self.table.append({})
            made = (to, count)
        self.table[state][char] = made
        return made

    def run(self, text: str) -> int:
        """Token count of ``text`` from the start state."""
        if len(self.states) > self.max_states:
            self._restart()
        table, state, count = self.table, 0, 0
        for char in text:
            step = table[state].get(char) or self.derive(state, char)
            state, count = step[0], count + step[1]
        return count


@dataclass(frozen=True)
class ChunkMap:
    """State map of a chunk. ``inside`` is None while the chunk holds no boundary; ``head`` is then all of it."""

    head: str
    inside: int | None = None
    tail: str = ""

    def then(self, other: ChunkMap, count) -> ChunkMap:
        """Both chunks one after the other; ``count`` counts a text between two boundaries."""
        left = self.head if self.inside is None else self.tail
        cut = bool(left) and not left.endswith(" ") and other.head.startswith(" ")
        if other.inside is None:
            if not cut:
                return ChunkMap(left + other.head) if self.inside is None else ChunkMap(self.head, self.inside, left + other.head)
            return ChunkMap(left, 0, other.head) if self.inside is None else ChunkMap(self.head, self.inside + count(left), other.head)
        if self.inside is None:
            return ChunkMap(left, count(other.head) + other.inside, other.tail) if cut else ChunkMap(left + other.head, other.inside, other.tail)
        middle = count(left) + count(other.head) if cut else count(left + other.head)
        return ChunkMap(self.head, self.inside + middle + other.inside, other.tail)


class PieceCounter:
    """Counts the tokens of whole texts for a sentencepiece BPE model file."""

    def __init__(self, model_file: str, chunk: int = 1 << 16):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=model_file)
        plain = [i for i in range(model.get_piece_size()) if not (model.is_byte(i) or model.is_control(i) or model.is_unknown(i))]
        self.chunk = chunk
        self.machine = BpeTransducer({model.id_to_piece(i): model.get_score(i) for i in plain})
        #: State maps of single words are constants, as each begins in the start state; a line end resets it as well.
        self.lines = "\n" not in self.machine.scores and "\n" not in "".join(self.machine.prefixes)
        self.words = Cache(lambda word: self._word(SPACE + word))
        self.rest = Cache(self.machine.run)

    def _word(self, word: str) -> int:
        if self.lines and "\n" in word:
            return word.count("\n") + sum(map(self.rest.__getitem__, word.split("\n")))
        return self.machine.run(word)

    def between(self, text: str) -> int:
        """Tokens of a text that begins and ends at boundaries (its first word begins with white space)."""
        if not text:
            return 0
        parts = text[1:].split(" ")
        if "" not in parts:
            return sum(map(self.words.__getitem__, parts))
        total, run = 0, ""
        for part in parts[:-1]:
            if part:
                total, run = total + self.words[run + part], ""
            else:
                run += SPACE
        return total + self.words[run + parts[-1]]

    def map_of(self, text: str) -> ChunkMap:
        first = re.search(r"(?<=[^ ]) ", text)
        if not first:
            return ChunkMap(text)
        body = text.rstrip(" ")
        last = len(body) if len(body) < len(text) else len(text[: text.rfind(" ") + 1].rstrip(" "))
        return ChunkMap(text[: first.start()], self.between(text[first.start() : last]), text[last:])

    def scan_counts(self, maps: list[ChunkMap]) -> list[ChunkMap]:
        """Inclusive prefix compositions of the chunks' maps, in logarithmically many rounds."""
        step, out = 1, list(maps)
        while step < len(out):
            out = [x if i < step else out[i - step].then(x, self.between) for i, x in enumerate(out)]
            step *= 2
        return out

    def count(self, text: str | None) -> int:
        if not text:
            return 0
        if not self.machine.resets:
            return self.machine.run(SPACE + text.replace(" ", SPACE))
        text = " " + text.replace(SPACE, " ")
        if len(text) <= self.chunk:
            return self.between(text)
        whole = self.scan_counts([self.map_of(text[i : i + self.chunk]) for i in range(0, len(text), self.chunk)])[-1]
        return self.between(whole.head) + (whole.inside or 0) + self.between(whole.tail)


@lru_cache(maxsize=2)
def counter(model_file: str) -> PieceCounter:
    """One compiled transducer for each worker process."""
    return PieceCounter(model_file)


def token_counts(docs: DataFrame, model_file: str, id_col: str = "doc_id", text_col: str = "text", limit: int = LIMIT) -> DataFrame:
    """(id, n_bytes, n_tokens, over_limit) for each row; one pass, no shuffle."""
    kind = docs.schema[id_col].dataType.simpleString()
    ids, texts = id_col, text_col

    def count(batches):
        tool = counter(model_file)
        for batch in batches:
            found = [x or "" for x in texts_of(batch, texts)]
            n = [tool.count(x) for x in found]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array([len(x.encode()) for x in found], pa.int64()), pa.array(n, pa.int64()), pa.array([x > limit for x in n], pa.bool_())],
                names=[ids, "n_bytes", "n_tokens", "over_limit"],
            )

    return docs.select(id_col, text_col).mapInArrow(count, f"`{id_col}` {kind}, n_bytes long, n_tokens long, over_limit boolean")
