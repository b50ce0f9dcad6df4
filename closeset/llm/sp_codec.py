"""SentencePiece encoding and decoding with a piece model's vocabulary and scores.

An Aho-Corasick automaton over the pieces reads text once; at each position the pieces that end there, found by
following output links, relax the best score, as in Viterbi's algorithm. The automaton runs over all distinct
words of a batch side by side: one numpy step moves every word by one character. Pieces of this kind of model
do not cross a word's first space mark, so the segmentation of a text is that of its words; runs of spaces
stay whole. A character without a piece is written as its bytes.
"""

from __future__ import annotations

import sys
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closeset.llm.common import small_batches

SPACE = "▁"
#: Added to a byte piece's score: bytes are only used where no piece fits.
BYTE_PENALTY = -1e6


class Automaton:
    """Goto with failures resolved, output links, and pieces, over characters numbered by first use."""

    def __init__(self, pieces: list[str], scores: list[float], ids: list[int]):
        chars = sorted({c for p in pieces for c in p})
        self.chars = np.array([ord(c) for c in chars], np.uint32)
        number = {c: i + 1 for i, c in enumerate(chars)}  # 0: a character of no piece
        width = len(chars) + 1
        goto: list[dict[int, int]] = [{}]
        end = [-1]
        for n, p in enumerate(pieces):
            s = 0
            for c in p:
                s = goto[s].setdefault(number[c], len(goto))
                if s == len(end):
                    goto.append({})
                    end.append(-1)
            end[s] = n
        fail, depth, order = [0] * len(goto), [0] * len(goto), [0]
        link = [0] * len(goto)  # the nearest shorter suffix that is a piece
        keys: dict[int, int] = {}
        for s in order:
            for c, t in goto[s].items():
                depth[t] = depth[s] + 1
                f = fail[s]
                while f and c not in goto[f]:
                    f = fail[f]
                fail[t] = goto[f].get(c, 0) if s else 0
                link[t] = fail[t] if end[fail[t]] >= 0 else link[fail[t]]
                order.append(t)
                keys[s * width + c] = t
        self.width = width
        uses = np.bincount(np.array([k % width for k in keys]), minlength=width)
        often = np.argsort(-uses, kind="stable")[:255]
        self.column = np.zeros(width, np.int64)  # characters of most transitions have a column of the dense table
        self.column[often] = np.arange(1, len(often) + 1)
        self.dense = np.zeros((len(goto), 256), np.int32)
        for s in order:  # a state's row is its failure state's, but for its own transitions
            if s:
                self.dense[s] = self.dense[fail[s]]
            for c, t in goto[s].items():
                if self.column[c]:
                    self.dense[s, self.column[c]] = t
        at = np.array(sorted(keys), np.int64)
        self.edge, self.target = at, np.array([keys[k] for k in at.tolist()], np.int64)
        self.fail, self.link, self.depth = (np.array(x, np.int64) for x in (fail, link, depth))
        self.end = np.array(end, np.int64)
        self.score, self.ids = np.array(scores, np.float64), np.array(ids, np.int64)

    def step(self, state: np.ndarray, char: np.ndarray) -> np.ndarray:
        """The next state of each word; failures are followed until a character can be read or the root is left."""
        column = self.column[char]
        out = self.dense[state, column].astype(np.int64)
        live = np.flatnonzero((column == 0) & (char > 0))
        now = state[live]
        while len(live):
            key = now * self.width + char[live]
            at = np.minimum(np.searchsorted(self.edge, key), len(self.edge) - 1)
            hit = self.edge[at] == key
            out[live[hit]] = self.target[at[hit]]
            stay = ~hit & (now > 0)
            live, now = live[stay], self.fail[now[stay]]
        return out

    def segment(self, words: list[str], byte_ids: np.ndarray, byte_scores: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids, offsets) of the best segmentation of each word; of equal scores the longer last piece wins."""
        if not words:
            return np.zeros(0, np.int64), np.zeros(1, np.int64)
        size = np.array([len(w) for w in words])
        order = np.argsort(-size, kind="stable")
        size = size[order]
        text = np.frombuffer("".join(words[i] for i in order).encode("utf-32-le"), np.uint32)
        head = np.concatenate([[0], np.cumsum(size)])
        at = np.minimum(np.searchsorted(self.chars, text), len(self.chars) - 1)
        char = np.where(self.chars[at] == text, at + 1, 0)
        total = len(text) + len(words)  # a word of n characters has n + 1 positions
        base = head[:-1] + np.arange(len(words))
        best = np.full(total, -np.inf)
        back, piece = np.zeros(total, np.int64), np.full(total, -1, np.int64)
        best[base] = 0
        state = np.zeros(len(words), np.int64)
        for p in range(1, int(size[0]) + 1 if len(size) else 0):
            n = int(np.searchsorted(-size, -p, "right"))  # words of at least p characters come first
            state = self.step(state[:n], char[head[:n] + p - 1])
            here = base[:n] + p
            s = np.where(self.end[state] >= 0, state, self.link[state])
            live = np.flatnonzero(s > 0)
            while len(live):
                at = s[live]
                k, d = self.end[at], self.depth[at]
                new = best[here[live] - d] + self.score[k]
                better = new > best[here[live]]
                w = here[live[better]]
                best[w], back[w], piece[w] = new[better], d[better], k[better]
                s[live] = self.link[at]
                live = live[s[live] > 0]
            lost = here[best[here] == -np.inf]
            if len(lost):  # no piece ends here: the character goes as bytes
                code = text[head[:n] + p - 1][best[here] == -np.inf]
                cost = np.array([sum(byte_scores[b] for b in chr(c).encode("utf-8", "surrogatepass")) for c in code.tolist()])
                best[lost], back[lost], piece[lost] = best[lost - 1] + cost, 1, -1 - code.astype(np.int64)
        ends = []  # from the last piece of every word to its first, side by side
        live, pos = np.arange(len(words)), size.copy()
        while len(live := live[pos[live] > 0]):
            at = base[live] + pos[live]
            ends.append((live, piece[at]))
            pos[live] -= back[at]
        many = lambda k: np.where(k >= 0, 1, 1 + (k < -0x80) + (k < -0x800) + (k < -0x10000))  # noqa: E731  ids of a piece or of a character's bytes
        count = np.zeros(len(words), np.int64)
        for live, k in ends:
            count[live] += many(k)
        rank = np.empty(len(words), np.int64)
        rank[order] = np.arange(len(words))
        offsets = np.concatenate([[0], np.cumsum(count[rank])])
        fill = offsets[1:][order].copy()
        ids = np.zeros(offsets[-1], np.int64)
        for live, k in ends:
            fill[live] -= many(k)
            whole = k >= 0
            ids[fill[live[whole]]] = self.ids[k[whole]]
            for w, c in zip(live[~whole].tolist(), (-1 - k[~whole]).tolist()):
                code = list(chr(c).encode("utf-8", "surrogatepass"))
                ids[fill[w] : fill[w] + len(code)] = byte_ids[code]
        return ids, offsets


def gather(flat: np.ndarray, offsets: np.ndarray, pick: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(values, lengths) of the picked runs of flat, one after the other."""
    size = offsets[pick + 1] - offsets[pick]
    shift = offsets[pick] - (np.cumsum(size) - size)
    return flat[np.repeat(shift, size) + np.arange(int(size.sum()))], size


class Codec:
    """Encoder and decoder of a .model file; its normal pieces, scores and byte pieces are used as they are."""

    def __init__(self, path: str):
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        n = sp.get_piece_size()
        normal = [i for i in range(n) if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i) or sp.is_unused(i))]
        self.pieces = [sp.id_to_piece(i) for i in range(n)]
        self.byte_ids, self.byte_scores = np.zeros(256, np.int64), np.full(256, BYTE_PENALTY)
        self.is_byte = np.zeros(n, bool)
        for i in range(n):
            if sp.is_byte(i):
                b = int(self.pieces[i][3:-1], 16)
                self.byte_ids[b], self.is_byte[i] = i, True
                self.byte_scores[b] = BYTE_PENALTY + sp.get_score(i)
        self.control = {i for i in range(n) if sp.is_control(i)}
        self.crossing = [self.pieces[i] for i in normal if SPACE in self.pieces[i].lstrip(SPACE)]
        self.automaton = Automaton([self.pieces[i] for i in normal], [sp.get_score(i) for i in normal], normal)
        raw = [b"" if i in self.control else bytes([int(p[3:-1], 16)]) if self.is_byte[i] else p.replace(SPACE, " ").encode() for i, p in enumerate(self.pieces)]
        raw[sp.unk_id()] = " ⁇ ".encode()
        self.raw, self.raw_at = np.frombuffer(b"".join(raw), np.uint8), np.concatenate([[0], np.cumsum([len(x) for x in raw])])

    def encode_flat(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(ids, offsets by text): a space mark is put in front and stands for each space; no other normalisation."""
        import re

        split = re.compile(f"{SPACE}*[^{SPACE}]+|{SPACE}+") if not self.crossing else re.compile("(?s).+")
        known: dict[str, int] = {}
        pick, words = [], []
        for t in texts:
            w = [known.setdefault(x, len(known)) for x in split.findall(SPACE + t.replace(" ", SPACE))] if t else []
            pick += w
            words.append(len(w))
        flat, at = self.automaton.segment(list(known), self.byte_ids, self.byte_scores)
        ids, size = gather(flat, at, np.array(pick, np.int64))
        return ids, np.concatenate([[0], np.cumsum(size)])[np.concatenate([[0], np.cumsum(words)])]

    def encode_batch(self, texts: list[str]) -> list[np.ndarray]:
        ids, at = self.encode_flat(texts)
        return [ids[p:q].astype(np.uint32) for p, q in zip(at[:-1], at[1:])]

    def decode_flat(self, ids: np.ndarray, at: np.ndarray) -> list[bytes]:
        """The bytes of each text; the space that encoding puts in front is taken off."""
        raw, size = gather(self.raw, self.raw_at, ids)
        ends = np.concatenate([[0], np.cumsum(size)])[at]
        body = raw.tobytes()
        return [body[p:q].removeprefix(b" ") for p, q in zip(ends[:-1], ends[1:])]

    def decode(self, ids) -> str:
        ids = np.asarray(ids, np.int64)
        return self.decode_flat(ids, np.array([0, len(ids)]))[0].decode("utf-8", "replace")


def codec(path: str) -> Codec:
    key = f"closeset codec {path}"
    if key not in sys.modules:
        sys.modules[key] = Codec(path)
    return sys.modules[key]


def slices(texts: list, most: int = 1 << 19):
    """(from, to) of runs of texts of so many characters together, or one longer text."""
    i, held = 0, 0
    for j, t in enumerate(texts):
        held += len(t or "")
        if held > most and j > i:
            yield i, j
            i, held = j, len(t or "")
    if i < len(texts):
        yield i, len(texts)


def encode(docs: DataFrame, model: str, ids: bool = True) -> DataFrame:
    """doc_id, n_pieces, n_bytes (pieces that stand for a byte), ids_crc32, exact (decoding gives the text back), ids if asked for.

    Null or empty text has no pieces and decodes to an empty text (exact is true). Very long texts take memory in
    proportion. Repeated rows are encoded alike; an empty table gives no rows; other columns are not read. A text
    with the space mark itself in it decodes with spaces instead, and is not exact.
    """
    small_batches(docs.sparkSession)

    def run(batches):
        c = codec(model)
        for batch in batches:
            texts = batch.column(1).to_pylist()
            for i, j in slices(texts):
                part = [t or "" for t in texts[i:j]]
                found, at = c.encode_flat(part)
                small = found.astype("<u4")
                cols = [
                    batch.column(0).slice(i, j - i),
                    pa.array(np.diff(at)),
                    pa.array(np.diff(np.concatenate([[0], np.cumsum(c.is_byte[found])])[at])),
                    pa.array([zlib.crc32(small[p:q].tobytes()) for p, q in zip(at[:-1], at[1:])], pa.int64()),
                    pa.array([x == t.encode("utf-8", "surrogatepass") for x, t in zip(c.decode_flat(found, at), part)]),
                ]
                if ids:
                    cols.append(pa.ListArray.from_arrays(pa.array(at.astype(np.int32)), pa.array(found.astype(np.int32))))
                yield pa.record_batch(cols, names=["doc_id", "n_pieces", "n_bytes", "ids_crc32", "exact", "ids"][: len(cols)])

    schema = "doc_id long, n_pieces long, n_bytes long, ids_crc32 long, exact boolean" + (", ids array<int>" if ids else "")
    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, schema)


def decode(encoded: DataFrame, model: str) -> DataFrame:
    """doc_id, text of every row of encoded(doc_id, ids): null ids give null text, no ids an empty one; repeats each; an empty
    table gives no rows; other columns are not read."""
    small_batches(encoded.sparkSession)

    def run(batches):
        c = codec(model)
        for batch in batches:
            yield pa.record_batch([batch.column(0), pa.array([None if x is None else c.decode(x) for x in batch.column(1).to_pylist()], pa.string())], names=["doc_id", "text"])

    return encoded.select(F.col("doc_id").cast("long"), F.col("ids").cast("array<int>")).mapInArrow(run, "doc_id long, text string")
