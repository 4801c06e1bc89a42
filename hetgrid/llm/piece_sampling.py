"""Sampled segmentation over the piece lattice: forward filtering, backward sampling.

The lattice of a text has an edge for every vocabulary piece and, for a character without a piece
of its own, one edge that spells its bytes.  The vocabulary file holds merge ranks, which become
weights by Zipf's law: piece of rank r weighs ``(r + 1) ** -alpha``.  Forward filtering sums the
weights of all paths to each place; backward sampling draws a path with exactly its share of the
total weight.  The draws are a counter-based hash of the row key, so a row's segmentation is the
same in any partitioning, batch or retry.

No piece reaches over a word start or a line feed, so the lattice falls apart into words: each
distinct word is filtered once and remembered, and all words of a batch are filtered and sampled
together in numpy steps; long words, and those whose weights need a scale, are filtered alone.  Decoding joins the pieces' bytes and gives the text back exactly; a literal word-start
sign in the text is spelled in bytes, so it is not taken for a blank.

Cases: a null text gives null ids, an empty text none; a null key counts as a key of its own;
repeated rows get equal ids; an empty table gives no rows; other columns are not read.
"""

from __future__ import annotations

import re
import zlib
from array import array
from functools import lru_cache

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame

ALPHA = 1.0
#: Lattice nodes that a worker remembers before it starts anew, and characters sampled together.
NODES, CHUNK_CHARS = 5_000_000, 600_000
#: Characters of a word that is filtered together with others.
TOGETHER = 200
#: A smaller weight of a place is scaled up.
LEAST = 1e-200
#: A sign behind each word that is in no text.
BEHIND = 0x110000
START = "▁"
#: A literal word-start sign while a text is cut up; never in valid text.
LITERAL = "\udfff"
WORDS = re.compile(f"\n|{START}*[^{START}\n]+|{START}+")
STEPS = 1 << 20
NO_PIECE = (-1, {})
# Fixed value: signs that often close a word.
CLOSING = ".,;:!?"
GOLD = np.uint64(0x9E3779B97F4A7C15)


@lru_cache(maxsize=2)
def vocabulary(path: str) -> tuple[dict[str, int], list[float], list[bytes], list[int]]:
    """Pieces by text, ranks, bytes by id, and ids of the 256 byte pieces."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    pieces, ranks, spelled, of_byte = {}, [], [], [0] * 256
    for i in range(model.get_piece_size()):
        text = model.id_to_piece(i)
        ranks.append(-model.get_score(i))
        if model.is_byte(i):
            of_byte[int(text[3:5], 16)] = i
            spelled.append(bytes([int(text[3:5], 16)]))
        elif model.is_control(i) or model.is_unknown(i):
            spelled.append(b"")
        else:
            spelled.append(text.replace(START, " ").encode())
            pieces[text] = i
    if any("\n" in p or START in p.lstrip(START) for p in pieces):
        raise ValueError("a piece reaches over a word start or a line feed")
    return pieces, ranks, spelled, of_byte


class Tree:
    """The letter tree of pieces in flat arrays: the branch behind a branch and a letter, and a branch's piece or -1."""

    def __init__(self, pieces: dict[str, int]):
        self.root, steps, numbers = np.full(BEHIND + 1, -1, np.int32), {}, []
        for text, number in pieces.items():
            at = -1
            for letter in map(ord, text):
                at = steps.setdefault((at, letter), len(numbers))
                if at == len(numbers):
                    numbers.append(-1)
            numbers[at] = number
        self.number, self.plain = np.array(numbers, np.int32), np.full((len(numbers), 128), -1, np.int32)
        rest = []
        for (at, letter), to in steps.items():
            if at < 0:
                self.root[letter] = to
            elif letter < 128:
                self.plain[at, letter] = to
            else:
                rest.append((at << 21 | letter, to))
        rest.sort()
        self.keys = np.array([k for k, _ in rest] + [np.iinfo(np.int64).max], np.int64)
        self.to = np.array([to for _, to in rest] + [-1], np.int32)

    def step(self, at: np.ndarray, letter: np.ndarray) -> np.ndarray:
        """The branches behind ``at``, -1 where there is none."""
        out = self.plain[at, np.minimum(letter, 127)]
        other = np.flatnonzero(letter > 127)
        if len(other):
            key = at[other].astype(np.int64) << 21 | letter[other]
            spot = np.searchsorted(self.keys, key)
            out[other] = np.where(self.keys[spot] == key, self.to[spot], -1)
        return out


@lru_cache(maxsize=2)
def tree_of(path: str) -> Tree:
    return Tree(vocabulary(path)[0])


class Ends(dict):
    """End nodes by word; a new word is filtered when it is asked for."""

    def __init__(self, filtered):
        super().__init__()
        self.filtered = filtered

    def __missing__(self, word: str) -> int:
        at = self[word] = self.filtered(word)
        return at


class Lattice:
    """Filtered lattices of words in flat arrays.

    Node ``k`` has the incoming edges ``first[k]`` up to the one whose cumulative share is 1;
    ``source`` is the node an edge comes from and ``piece`` its id, or, from ``vocabulary size``
    on, the number of a spelled character.
    """

    def __init__(self, path: str, alpha: float = ALPHA):
        self.pieces, ranks, self.spelled, self.of_byte = vocabulary(path)
        last = max((r for r in ranks if r < 1e8), default=1.0)
        self.weight = [(min(r, last) + 1) ** -alpha for r in ranks]
        self.weights, self.flat_tree = np.array(self.weight), tree_of(path)
        self.fallback = (last + 2) ** -alpha
        #: letter tree of the pieces: (id or -1, further letters) by letter
        self.tree: dict = {}
        for text, number in self.pieces.items():
            branch = self.tree
            for letter in text[:-1]:
                branch = branch.setdefault(letter, (-1, {}))[1]
            branch[text[-1]] = (number, branch.get(text[-1], (-1, {}))[1])
        self.longest = max(map(len, self.pieces), default=1)
        #: signs that no piece puts behind a letter: behind a word they are a step of their own
        crossed = {b for p in self.pieces for a, b in zip(p, p[1:], strict=False) if a.isalpha()}
        self.closing = frozenset(c for c in CLOSING if c in self.pieces and c not in crossed)
        self.chars: dict[str, int] = {}
        self.char_ids: list[list[int]] = []
        self.reset()

    def reset(self) -> None:
        self.ends = Ends(self._filter)
        self.first, self.share, self.source, self.piece = array("i"), array("d"), array("i"), array("i")
        self.nodes = 0

    def spelling(self, char: str) -> tuple[int, int]:
        """Id for a character that has no piece, and its number of bytes."""
        raw = (START if char == LITERAL else char).encode("utf-8", "surrogatepass")
        if len(raw) == 1:
            return self.of_byte[raw[0]], 1
        number = self.chars.setdefault(char, len(self.chars))
        if number == len(self.char_ids):
            self.char_ids.append([self.of_byte[b] for b in raw])
        return len(self.spelled) + number, len(raw)

    def _hangs(self, word: str) -> bool:
        """Whether a word is one that ends with a letter and a closing sign."""
        return word[-1] in self.closing and len(word) > 1 and word[-2].isalpha()

    def _filter_all(self, words: list[str]) -> None:
        """Filter and remember words of up to ``TOGETHER`` characters; sums are made in the order of ``_filter``.

        Words whose weights need a scale are not remembered.
        """
        sizes = np.array(list(map(len, words)), np.int64)
        starts = np.cumsum(sizes + 1) - (sizes + 1)
        slots = int(sizes.sum()) + len(words)
        letter = np.full(slots, BEHIND, np.int64)
        at = np.delete(np.arange(slots), starts + sizes)
        letter[at] = np.frombuffer("".join(words).encode("utf-32-le", "surrogatepass"), np.uint32)
        tree = self.flat_tree
        branch = tree.root[letter[at]]
        number = np.where(branch >= 0, tree.number[branch], -1)
        bare = np.flatnonzero(number < 0)
        piece, weight = number.copy(), self.weights[number]
        if len(bare):
            chars, of = np.unique(letter[at[bare]], return_inverse=True)
            spelled = [self.spelling(chr(c)) for c in chars.tolist()]
            piece[bare] = np.array([x for x, _ in spelled], np.int32)[of]
            weight[bare] = np.array([self.fallback**size for _, size in spelled])[of]
        edges = [(at, at + 1, piece, weight)]
        # a sign that has no piece of its own begins longer ones only where the tree goes on, as in ``_filter``
        live = np.flatnonzero(branch >= 0)
        source, branch, end = at[live], branch[live], at[live] + 1
        while len(source):
            branch = tree.step(branch, letter[end])
            on = np.flatnonzero(branch >= 0)
            source, branch, end = source[on], branch[on], end[on] + 1
            number = tree.number[branch]
            found = np.flatnonzero(number >= 0)
            edges.append((source[found], end[found], number[found], self.weights[number[found]]))
        source, end, piece, weight = (np.concatenate(x) for x in zip(*edges, strict=True))
        total, run = np.zeros(slots), np.empty(len(source))
        total[starts] = 1.0
        place = source - np.repeat(starts, sizes + 1)[source]
        order = np.argsort(place, kind="stable")
        bounds = np.searchsorted(place[order], np.arange(int(sizes.max()) + 1))
        for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
            # from one place of a word each edge leads to another place
            here = order[a:b]
            run[here] = total[end[here]] = total[end[here]] + total[source[here]] * weight[here]
        order = np.lexsort((source, end))
        source, end, piece = source[order], end[order], piece[order]
        with np.errstate(invalid="ignore", divide="ignore"):
            share = run[order] / total[end]
        many = np.bincount(end, minlength=slots)
        first = len(self.piece) + np.cumsum(many) - many
        first[starts] = -1
        self.first.frombytes(first.astype(np.int32).tobytes())
        self.share.frombytes(share.tobytes())
        self.source.frombytes((self.nodes + source).astype(np.int32).tobytes())
        self.piece.frombytes(piece.astype(np.int32).tobytes())
        fits = np.minimum.reduceat(total, starts) >= LEAST
        self.ends.update((w, e) for w, e, f in zip(words, (self.nodes + starts + sizes).tolist(), fits.tolist(), strict=True) if f)
        self.nodes += slots

    def _filter(self, word: str) -> int:
        """Weights are kept as plain products; a long word is scaled as it goes.

        A closing sign hangs on the lattice of the word before it.
        """
        if self._hangs(word):
            before, edges = self.ends[word[:-1]], len(self.piece)
            self.first.append(edges)
            self.share.append(1.0)
            self.source.append(before)
            self.piece.append(self.pieces[word[-1]])
            self.nodes += 1
            return self.nodes - 1
        n, base = len(word), self.nodes
        tree, weight, total = self.tree, self.weight, [0.0] * (n + 1)
        arriving: list[list[tuple[int, int, float]]] = [[] for _ in range(n + 1)]
        total[0] = 1.0
        for i in range(n):
            here = total[i]
            if here < LEAST:
                # nothing reaches further than the longest piece, so only these places need the scale
                for j in range(i, min(n, i + self.longest) + 1):
                    total[j] *= 1e200
                    arriving[j] = [(s, p, r * 1e200) for s, p, r in arriving[j]]
                here = total[i]
            source = base + i
            found, branch = tree.get(word[i], NO_PIECE)
            if found < 0:
                spelled, size = self.spelling(word[i])
                run = total[i + 1] = total[i + 1] + here * self.fallback**size
                arriving[i + 1].append((source, spelled, run))
            else:
                run = total[i + 1] = total[i + 1] + here * weight[found]
                arriving[i + 1].append((source, found, run))
            j = i + 1
            while branch and j < n:
                step = branch.get(word[j])
                if step is None:
                    break
                found, branch = step
                j += 1
                if found >= 0:
                    run = total[j] = total[j] + here * weight[found]
                    arriving[j].append((source, found, run))
        first, edges = [-1], len(self.piece)
        new_share, new_source, new_piece = [], [], []
        for j in range(1, n + 1):
            first.append(edges)
            coming, whole = arriving[j], arriving[j][-1][2]
            edges += len(coming)
            for source, piece, run in coming:
                new_source.append(source)
                new_piece.append(piece)
                new_share.append(run / whole)
        self.first.extend(first)
        self.share.extend(new_share)
        self.source.extend(new_source)
        self.piece.extend(new_piece)
        self.nodes += n + 1
        return base + n

    def sample(self, texts: list[str], seeds: list[int]) -> list[np.ndarray]:
        """Ids of each text, drawn from its seed."""
        if self.nodes > NODES:
            self.reset()
        words: list[str] = []
        counts = []
        for text in texts:
            before = len(words)
            if text:
                words += WORDS.findall(START + text.replace(START, LITERAL).replace(" ", START))
            counts.append(len(words) - before)
        new = {w[:-1] if self._hangs(w) else w for w in set(words) if w not in self.ends}
        if new := [w for w in new if len(w) <= TOGETHER and w not in self.ends]:
            self._filter_all(new)
        ends = list(map(self.ends.__getitem__, words))
        first, share = np.frombuffer(self.first, np.int32), np.frombuffer(self.share, np.float64)
        source, piece = np.frombuffer(self.source, np.int32), np.frombuffer(self.piece, np.int32)
        node, counts = np.array(ends, np.int64), np.array(counts, np.int64)
        starts = np.cumsum(counts) - counts
        place = (np.arange(len(node)) - np.repeat(starts, counts)).astype(np.uint64)
        seed = np.repeat(np.array(seeds, np.uint64), counts) + place * np.uint64(STEPS) * GOLD
        live, drawn, step = np.arange(len(node)), [], 0
        while len(live):
            edge = first[node[live]]
            draw = _uniform(seed[live] + np.uint64(step * int(GOLD) % (1 << 64)))
            more = np.flatnonzero(share[edge] <= draw)
            while len(more):
                edge[more] += 1
                more = more[share[edge[more]] <= draw[more]]
            drawn.append((live, piece[edge]))
            node[live] = source[edge]
            live, step = live[first[node[live]] >= 0], step + 1
        sizes = np.zeros(len(node), np.int64)
        for at, _ in drawn:
            sizes[at] += 1
        last = np.cumsum(sizes) - 1
        flat = np.empty(int(sizes.sum()), np.int64)
        for step, (at, ids) in enumerate(drawn):
            flat[last[at] - step] = ids
        bounds = np.concatenate([[0], np.cumsum(np.bincount(np.repeat(np.arange(len(counts)), counts), sizes, len(counts)).astype(np.int64))])
        del first, share, source, piece
        return [self._spelled_out(flat[a:b]) for a, b in zip(bounds[:-1], bounds[1:], strict=True)]

    def _spelled_out(self, ids: np.ndarray) -> np.ndarray:
        odd = np.flatnonzero(ids >= len(self.spelled))
        if not len(odd):
            return ids.astype(np.int32)
        out, before = [], 0
        for k in odd.tolist():
            out += [ids[before:k], np.array(self.char_ids[int(ids[k]) - len(self.spelled)], np.int64)]
            before = k + 1
        return np.concatenate([*out, ids[before:]]).astype(np.int32)

    def decode(self, ids: np.ndarray) -> str:
        """The text, without the blank that stands for the first word start."""
        return b"".join(map(self.spelled.__getitem__, ids.tolist())).decode("utf-8", "surrogatepass")[1:]


def _uniform(x: np.ndarray) -> np.ndarray:
    """Counter values scrambled to numbers in [0, 1)."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return ((x ^ (x >> np.uint64(31))) >> np.uint64(11)).astype(np.float64) / 2.0**53


def seed_of(key, salt: int) -> int:
    return xxhash.xxh3_64_intdigest(repr(None if key is None or key is pd.NA else int(key)).encode(), seed=salt)


def sample_segmentations(docs: DataFrame, model_path: str, salt: int = 0, alpha: float = ALPHA, with_ids: bool = True) -> DataFrame:
    """``(doc_id, n_pieces, ids_crc32, lossless)`` and, if asked, ``ids``.

    ``lossless`` tells whether decoding the ids gave the text back.
    """

    def run(batches):
        lattice = Lattice(model_path, alpha)
        for batch in batches:
            keys, texts = batch["doc_id"].tolist(), batch["text"].tolist()
            at = 0
            while at < len(texts):
                to, chars = at, 0
                while to < len(texts) and (to == at or chars < CHUNK_CHARS):
                    chars += len(texts[to] or "")
                    to += 1
                part = [t or "" for t in texts[at:to]]
                made = lattice.sample(part, [seed_of(None if k != k else k, salt) for k in keys[at:to]])
                rows = []
                for key, text, ids in zip(keys[at:to], texts[at:to], made, strict=True):
                    if text is None:
                        rows.append((key, None, None, None, None))
                    else:
                        rows.append((key, len(ids), zlib.crc32(ids.astype("<u4").tobytes()), lattice.decode(ids) == text, ids))
                out = pd.DataFrame(rows, columns=["doc_id", "n_pieces", "ids_crc32", "lossless", "ids"])
                out = out.astype({"doc_id": "Int64", "n_pieces": "Int64", "ids_crc32": "Int64"})
                yield out if with_ids else out.drop(columns="ids")
                at = to

    schema = "doc_id long, n_pieces long, ids_crc32 long, lossless boolean" + ", ids array<int>" * with_ids
    return docs.select("doc_id", "text").mapInPandas(run, schema)
