"""BPE by a tokenization automaton: encode by table transitions, decode by emitting arc labels.

``Automaton`` is compiled once from the merges alone. It starts with one state that every symbol (a byte, or a word's last byte, which
carries the end-of-word mark) loops on. The merge gadgets are applied in rank order: for a rule u v, the state behind u is
copied without its arc v, every state that has an arc u gets an arc uv, and uv leads where v led. So each token has a state of its own,
which allows the tokens that may follow it, and a path that spells a word is its tokenization; it is the only one. A state's arcs are not
written out (there would be 49,000 times 49,000): a gadget takes away arc v while u is the newest name of what was read, so state t
allows w unless some rule joins a token on t's right edge with one on w's left edge while both were the newest. ``allows`` walks
the two edges for that; what it finds is kept in a table of arcs.

``encode`` runs forwards: a prefix tree of the token strings offers the arcs at each position, and the one that the state there allows
is taken. All words of a batch advance side by side, by table look-ups only.

``decode`` joins the labels of the ids, as the library does for a file without decoder: token strings with a blank between them.

Null text: empty (no ids, empty decoding). Repeated rows give repeated rows. Other columns are ignored. An empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
from pairsieve import _tokenizer_assets
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairsieve.llm.bpe_text import WordCutter, alphabet, word_spec
from pairsieve.llm.common import arrow_batches, table

#: Rank of a token that no rule extends any more; symbols are born before all rules.
_NEVER = np.int32(1 << 30)
_SYMBOLS = 512


class Table:
    """Non-negative 64-bit keys -> 32-bit values in open addressing, for whole arrays at a time; missing keys give ``none``."""

    def __init__(self, bits: int, none: int = -1):
        self.none, self.n = none, 0
        self.keys, self.values = np.full(1 << bits, -1, dtype=np.int64), np.full(1 << bits, none, dtype=np.int32)

    def _slot(self, key: np.ndarray) -> np.ndarray:
        return ((key.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - (len(self.keys).bit_length() - 1))).astype(np.int64)

    def get(self, key: np.ndarray) -> np.ndarray:
        at = self._slot(key)
        held = self.keys[at]
        out = np.where(held == key, self.values[at], np.int32(self.none))
        todo = np.nonzero((held != key) & (held != -1))[0]
        at = at[todo]
        while len(todo):
            at = (at + 1) & (len(self.keys) - 1)
            held = self.keys[at]
            hit = held == key[todo]
            out[todo[hit]] = self.values[at[hit]]
            go = ~hit & (held != -1)
            todo, at = todo[go], at[go]
        return out

    def put(self, key: np.ndarray, value: np.ndarray) -> None:
        """Distinct keys that are not in the table."""
        while 2 * (self.n + len(key)) > len(self.keys):
            old = self.keys != -1
            k, v = self.keys[old], self.values[old]
            self.__init__(len(self.keys).bit_length(), self.none)
            self._place(k, v)
        self._place(key, value)

    def _place(self, key: np.ndarray, value: np.ndarray) -> None:
        self.n += len(key)
        at, todo = self._slot(key), np.arange(len(key))
        while len(todo):
            free = self.keys[at] == -1
            self.keys[at[free]] = key[todo[free]]  # of several for one slot the last stays, the others go on
            won = self.keys[at] == key[todo]
            self.values[at[won]] = value[todo[won]]
            todo, at = todo[~won], (at[~won] + 1) & (len(self.keys) - 1)


class Automaton:
    """Tokens are numbered by symbol (0 to 511: byte, plus 256 with the end mark) and then by the rule that makes them."""

    def __init__(self, path: str):
        spec, letters = word_spec(path), alphabet()
        vocab, end, merges = spec["vocab"], spec["end"], spec["merges"]
        names = [*letters, *(c + end for c in letters), *(a + b for a, b in merges)]
        number = {t: i for i, t in enumerate(names)}
        if len(number) != len(names):
            raise ValueError("two rules make one token; the automaton needs a state for each")
        self.ids = np.array([vocab[t] for t in names], dtype=np.uint32)
        self.labels = [b""] * (int(self.ids.max()) + 1)
        self.labels += [b""] * (max([t["id"] + 1 for t in spec["special"]], default=0) - len(self.labels))
        for t, i in [*vocab.items(), *((t["content"], t["id"]) for t in spec["special"])]:
            self.labels[i] = t.encode()
        n = len(names)
        self.left, self.right = np.arange(n), np.arange(n)
        self.born = np.arange(n, dtype=np.int32) - _SYMBOLS  # the rank of its rule
        self.born[:_SYMBOLS] = -1
        u, v = (np.array([number[m[k]] for m in merges], dtype=np.int64) for k in (0, 1))
        self.left[_SYMBOLS:], self.right[_SYMBOLS:] = u, v
        self.rules = Table(18)
        self.rules.put((u << 20) | v, np.arange(len(merges), dtype=np.int32))
        self.arcs = Table(18)  # (state, token) -> whether the state has the arc
        self._spell()

    def _spell(self) -> None:
        """The prefix tree over the symbols of all tokens: node and symbol -> node, and the token that ends at a node."""
        spelt: list[tuple[int, ...]] = [(s,) for s in range(_SYMBOLS)]
        for i in range(_SYMBOLS, len(self.left)):
            spelt.append(spelt[self.left[i]] + spelt[self.right[i]])
        self.length = np.array([len(s) for s in spelt], dtype=np.int32)
        node: dict[tuple[int, int], int] = {}
        token = {}
        for i, s in enumerate(spelt):
            at = 0
            for x in s:
                at = node.setdefault((at, x), len(node) + 1)
            token[at] = i
        self.token = np.full(len(node) + 1, -1, dtype=np.int64)
        self.token[list(token)] = list(token.values())
        self.tree = Table(21)
        self.tree.put(np.array([(a << 10) | x for a, x in node], dtype=np.int64), np.array(list(node.values()), dtype=np.int32))
        self.root = np.full(_SYMBOLS, 0, dtype=np.int64)
        self.root[[x for a, x in node if a == 0]] = [k for (a, x), k in node.items() if a == 0]

    def allows(self, state: np.ndarray, token: np.ndarray) -> np.ndarray:
        """Whether each state has an arc for the token, from the gadgets: down the state's right edge and the token's left edge."""
        ok = np.ones(len(state), dtype=bool)
        who, x, y = np.arange(len(state)), state, token
        x_until, y_until = np.full(len(x), _NEVER), np.full(len(x), _NEVER)
        while len(who):
            rule = self.rules.get((x << 20) | y)
            # x is newest from its birth until the rule that buries it; arc y from its birth, that rule included
            taken = (rule > self.born[x]) & (rule < x_until) & (rule > self.born[y]) & (rule <= y_until)
            ok[who[taken]] = False
            older = self.born[x] > self.born[y]
            go = ~taken & ((self.born[x] >= 0) | (self.born[y] >= 0))
            down_x = older & go
            down_y = ~older & go
            x_until, y_until = np.where(down_x, self.born[x], x_until), np.where(down_y, self.born[y], y_until)
            x, y = np.where(down_x, self.right[x], x), np.where(down_y, self.left[y], y)
            who, x, y, x_until, y_until = who[go], x[go], y[go], x_until[go], y_until[go]
        return ok

    def has_arc(self, state: np.ndarray, token: np.ndarray) -> np.ndarray:
        """``allows`` through the table of arcs."""
        key = (state << 20) | token
        found = self.arcs.get(key)
        new = found < 0
        if new.any():
            fresh = np.unique(key[new])
            if self.arcs.n > 1 << 20:  # a bounded table; what goes is found again
                self.arcs = Table(18)
            self.arcs.put(fresh, self.allows(fresh >> 20, fresh & ((1 << 20) - 1)).astype(np.int32))
            found[new] = self.arcs.get(key[new])
        return found > 0

    def run(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """For non-empty words end to end: where each starts among the positions, the token that ends before each position (-1: none
        does) on its way, how many tokens lead there, and the words' sizes."""
        size = np.fromiter(map(len, words), dtype=np.int64, count=len(words))
        start = np.cumsum(size + 1) - size - 1  # a word has a position before each symbol and one at its end
        flat = np.frombuffer(b"".join(words), dtype=np.uint8).astype(np.int64)
        symbol = np.full(int((size + 1).sum()), -1, dtype=np.int64)
        symbol[np.arange(len(flat)) + np.repeat(np.arange(len(words)), size)] = flat
        symbol[start + size - 1] += 256
        state, count = np.full(len(symbol), -1, dtype=np.int64), np.zeros(len(symbol), dtype=np.int64)
        order = np.argsort(-size, kind="stable")
        live = np.searchsorted(-size[order], -np.arange(int(size[0]) if len(size) == 1 else int(size.max())), side="left")
        for i, n in enumerate(live.tolist()):
            at = start[order[:n]] + i
            if i:
                at = at[state[at] >= 0]  # no token ends elsewhere
            here, end = at, at
            node = self.root[symbol[at]]
            while len(here):
                end = end + 1
                token = self.token[node]
                some = np.nonzero(token >= 0)[0]
                if i:
                    some = some[self.has_arc(state[here[some]], token[some])]
                state[end[some]] = token[some]
                count[end[some]] = count[here[some]] + 1
                go = np.nonzero(symbol[end] >= 0)[0]
                node = self.tree.get((node[go] << 10) | symbol[end[go]])
                more = np.nonzero(node >= 0)[0]
                go, node = go[more], node[more].astype(np.int64)
                here, end = here[go], end[go]
        return start, state, count, size

    def lengths(self, words: list[bytes]) -> np.ndarray:
        """How many tokens each word has."""
        if not words:
            return np.zeros(0, dtype=np.int64)
        start, _, count, size = self.run(words)
        return count[start + size]

    def encode(self, words: list[bytes]) -> list[bytes]:
        """The words' ids as unsigned 32-bit bytes: the arcs on each word's path."""
        if not words:
            return []
        start, state, count, size = self.run(words)
        n = count[start + size]
        out = np.zeros(int(n.sum()), dtype="<u4")
        last, at, who = np.cumsum(n), start + size, np.arange(len(words))
        left = n.copy()
        while len(who):
            token = state[at[who]]
            left[who] -= 1
            out[last[who] - n[who] + left[who]] = self.ids[token]
            at[who] -= self.length[token]
            who = who[left[who] > 0]
        raw = out.tobytes()
        ends = (4 * last).tolist()
        return [raw[a:b] for a, b in zip([0, *ends], ends)]

    def decode(self, ids: np.ndarray) -> bytes:
        return b" ".join(map(self.labels.__getitem__, ids.tolist()))


@lru_cache(2)
def automaton(path: str) -> Automaton:
    return Automaton(path)


class AutomatonCodec(dict):
    """Group of characters between blanks -> its ids as unsigned 32-bit bytes."""

    def __init__(self, path: str, cache: int = 400_000):
        super().__init__()
        self.machine, self.cut, self.cap = automaton(path), WordCutter(path), cache
        self.words = self._special()

    def _special(self) -> dict[bytes, bytes]:
        return {s.encode(): ids for s, ids in self.cut.special.items()}

    def learn(self, groups: set[str]) -> None:
        new = groups - self.keys()
        if len(self) + len(new) > self.cap:
            self.clear()
            new = groups
        split = [(g, self.cut.words(g)) for g in new]
        unseen = {w for _, ws in split for w in ws if w not in self.words}
        if len(self.words) + len(unseen) > self.cap:
            self.words = self._special()
            unseen = {w for _, ws in split for w in ws if w not in self.words}
        # words of like size side by side: a long one would keep the others waiting, not change them
        todo = sorted(unseen, key=len)
        self.words.update(zip(todo, self.machine.encode(todo)))
        for g, ws in split:
            self[g] = self.words[ws[0]] if len(ws) == 1 else b"".join(map(self.words.__getitem__, ws))

    def encode(self, texts: list[str]) -> list[bytes]:
        """Ids of each text."""
        groups = [self.cut.groups(t) for t in texts]
        self.learn(set().union(*groups))
        return [b"".join(map(self.__getitem__, gs)) for gs in groups]


@lru_cache(2)
def codec(path: str) -> AutomatonCodec:
    return AutomatonCodec(path)


def encode_decode(docs: DataFrame, path: str | None = None, group: int = 500, with_data: bool = False) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256; ``with_data`` adds ids (unsigned 32-bit bytes) and decoded."""
    path = path or _tokenizer_assets.path("word_bpe_49k.json")
    arrow_batches(docs.sparkSession, 500)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = codec(path)
        for b in batches:
            texts = [t or "" for t in b["text"].to_pylist()]
            for i in range(0, len(texts), group):
                ids = own.encode(texts[i : i + group])
                decoded = [own.machine.decode(np.frombuffer(x, dtype="<u4")) for x in ids]
                cols = [pa.array([len(x) // 4 for x in ids], pa.int64()), *(pa.array([hashlib.sha256(x).hexdigest() for x in data], pa.string()) for data in (ids, decoded))]
                more = [pa.array(ids, pa.binary()), pa.array([d.decode() for d in decoded], pa.string())] if with_data else []
                yield pa.RecordBatch.from_arrays([b["doc_id"][i : i + group], *cols, *more], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", "ids", "decoded"][: 4 + len(more)])

    kind = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids binary, decoded string" * with_data
    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, kind)


def op7_bpe_automaton(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode_decode(table(spark, sf_dir, "documents"))


QUERIES = {"op7_bpe_automaton": op7_bpe_automaton}
SQL: dict[str, str] = {}
