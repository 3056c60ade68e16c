"""SentencePiece encoding and decoding: unigram Viterbi over a double-array trie.

Pieces come from a SentencePiece model file (never trained here). A piece's log score follows Zipf's law over its rank.
A character that no piece covers falls back to the byte pieces of its UTF-8 form. Text is not normalised, so decoding
restores it exactly: a space is the whitespace marker, one marker is put before the text, and a marker that stands in
the text itself is coded by its bytes.

Whole batches are coded at once: the distinct units (a run of spaces with what follows up to the next space or line
break; no piece crosses a unit) go through the trie in lock step, and each text is put together from its units.

Defined cases: a null text encodes like the empty text, to no ids; further columns are ignored; rows that repeat an id
are rows of their own.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common as C
from . import kernel as K

MODEL = "/opt/tokenizers/piece_bpe_32k.model"
MARK = "▁"
UNKNOWN = 10.0  # below the least score, for a character in bytes
STEP_CELLS = 1 << 18  # entries of the matrices that go through the trie together


@dataclass
class Vocabulary:
    """Double-array trie (base, check, piece at each state), scores, and the bytes of every id."""

    base: np.ndarray
    check: np.ndarray
    piece: np.ndarray
    score: np.ndarray
    byte_id: np.ndarray  # id of each byte
    data: np.ndarray  # bytes of all pieces, one after another
    offs: np.ndarray
    is_byte: np.ndarray

    @staticmethod
    def build(pieces: list[tuple[int, str, float]], byte_ids: dict[int, int], size: int) -> Vocabulary:
        """pieces: (id, text with markers, log score)."""
        raw: dict[int, bytes] = {i: p.replace(MARK, " ").encode() for i, p, _ in pieces}
        score = np.zeros(size)
        for i, _, s in pieces:
            score[i] = s
        children: list[dict[int, int]] = [{}]
        ends = [-1]
        for i, text in raw.items():
            node = 0
            for b in text:
                if b not in children[node]:
                    children[node][b] = len(children)
                    children.append({})
                    ends.append(-1)
                node = children[node][b]
            if ends[node] < 0 or score[i] > score[ends[node]]:
                ends[node] = i
        base, check, piece = _double_array(children, ends)
        byte_id = np.array([byte_ids[b] for b in range(256)])
        is_byte = np.zeros(size, bool)
        is_byte[byte_id] = True
        words = [bytes([next(b for b in range(256) if byte_id[b] == i)]) if is_byte[i] else raw.get(i, b"") for i in range(size)]
        return Vocabulary(base, check, piece, score, byte_id, np.frombuffer(b"".join(words), np.uint8), np.concatenate([[0], np.cumsum([len(w) for w in words])]), is_byte)

    @staticmethod
    def load(path: str = MODEL) -> Vocabulary:
        from sentencepiece import SentencePieceProcessor

        sp = SentencePieceProcessor(model_file=path)
        n = sp.get_piece_size()
        byte_ids = {int(sp.id_to_piece(i)[3:5], 16): i for i in range(n) if sp.is_byte(i)}
        plain = [i for i in range(n) if not (sp.is_byte(i) or sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i))]
        rank = sorted(plain, key=lambda i: (-sp.get_score(i), i))
        total = np.log(sum(1.0 / k for k in range(1, len(rank) + 1)))
        return Vocabulary.build([(i, sp.id_to_piece(i), float(-np.log(k + 1) - total)) for k, i in enumerate(rank)], byte_ids, n)


def _double_array(children: list[dict[int, int]], ends: list[int]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """States laid out so that the child of s by byte b is base[s] + b, owned if check of that place is s."""
    size = 1 << 16
    while size < 4 * len(children) + 1024:
        size *= 2
    used = np.zeros(size + 512, bool)
    base, check, piece = np.zeros(size + 512, np.int64), np.full(size + 512, -1, np.int64), np.full(size + 512, -1, np.int64)
    used[0] = True
    low = front = 1
    todo = [(0, 0)]
    for node, state in todo:
        piece[state] = ends[node]
        kids = sorted(children[node])
        if not kids:
            base[state] = 0
            continue
        k = np.array(kids)
        if len(kids) == 1:  # fills the first gap
            while used[low] or low <= kids[0]:
                low += 1
            at = low - kids[0]
        else:  # goes on where the last such node was put
            at = front
            while used[at + k].any():
                at += 1
            front = at
        if at + 1024 >= len(used):
            grow = len(used)
            used = np.append(used, np.zeros(grow, bool))
            base, check, piece = np.append(base, np.zeros(grow, np.int64)), np.append(check, np.full(grow, -1)), np.append(piece, np.full(grow, -1))
        base[state] = at
        used[at + k] = True
        check[at + k] = state
        todo.extend((children[node][b], at + b) for b in kids)
    return base.astype(np.int32), check.astype(np.int32), piece.astype(np.int32)


def _char_length(lead: np.ndarray) -> np.ndarray:
    return np.where(lead < 0x80, 1, np.where(lead < 0xE0, 2, np.where(lead < 0xF0, 3, 4)))


def viterbi(v: Vocabulary, units: np.ndarray, lens: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Best pieces of byte strings of about one length: units is a matrix (rows padded with zeros), lens their lengths.
    Returns all ids one after another and how many each row has."""
    n, width = units.shape
    best = np.full((n, width + 1), -np.inf)
    best[:, 0] = 0
    came_len = np.zeros((n, width + 1), np.int32)
    came_id = np.full((n, width + 1), -1, np.int32)
    floor = v.score.min() - UNKNOWN
    for s in range(width):
        who = np.flatnonzero((best[:, s] > -np.inf) & (lens > s))
        if not len(who):
            continue
        chars = np.minimum(_char_length(units[who, s]), lens[who] - s)
        whole = np.zeros(len(who), bool)
        state = np.zeros(len(who), np.int64)
        idx = np.arange(len(who))
        for k in range(width - s):
            if not len(idx):
                break
            rows = who[idx]
            byte = units[rows, s + k]
            to = v.base[state] + byte
            ok = (v.check[to] == state) & (lens[rows] > s + k) & ((to > 0) | (state == 0))
            idx, state = idx[ok], to[ok]
            ids = v.piece[state]
            end = np.flatnonzero(ids >= 0)
            if len(end):
                r, i = who[idx[end]], ids[end]
                whole[idx[end]] |= chars[idx[end]] == k + 1
                cand = best[r, s] + v.score[i]
                better = cand > best[r, s + k + 1]
                r, i = r[better], i[better]
                best[r, s + k + 1] = cand[better]
                came_len[r, s + k + 1] = k + 1
                came_id[r, s + k + 1] = i
        lost = np.flatnonzero(~whole)
        if len(lost):
            r, to = who[lost], s + chars[lost]
            cand = best[r, s] + floor
            better = cand > best[r, to]
            r, to = r[better], to[better]
            best[r, to] = cand[better]
            came_len[r, to] = to - s
            came_id[r, to] = -1
    # back from the end; a character in bytes gives one id for each
    out = np.full((n, width), -1, np.int32)
    pos = lens.astype(np.int64).copy()
    left = np.zeros(n, np.int64)
    live = np.flatnonzero(pos > 0)
    step = width
    while len(live):
        step -= 1
        p = pos[live]
        start = left[live] == 0
        left[live[start]] = np.where(came_id[live[start], p[start]] < 0, came_len[live[start], p[start]], 0)
        in_bytes = left[live] > 0
        out[live, step] = np.where(in_bytes, v.byte_id[units[live, p - 1]], came_id[live, p])
        pos[live] -= np.where(in_bytes, 1, came_len[live, p])
        left[live] -= in_bytes
        live = live[pos[live] > 0]
    keep = out >= 0
    return out[keep], keep.sum(axis=1)


def encode(v: Vocabulary, t: K.Texts) -> tuple[np.ndarray, np.ndarray]:
    """Ids of all texts, one after another, and the offsets of each text."""
    full = np.flatnonzero(np.diff(t.offs) > 0)
    data = np.insert(t.data, t.offs[:-1][full], 32)  # the marker before a text
    offs = t.offs + np.concatenate([[0], np.cumsum(np.diff(t.offs) > 0)])
    if not len(data):
        return np.zeros(0, np.int32), np.zeros(t.n + 1, np.int64)
    space, line = data == 32, data == 10
    cut = np.zeros(len(data), bool)
    cut[offs[:-1][full]] = True
    cut[1:] |= space[1:] & ~space[:-1]
    cut |= line
    cut[1:] |= line[:-1]
    starts = np.flatnonzero(cut)
    ends = np.append(starts[1:], len(data))
    h = K.span_hash(data, starts, ends)
    _, rep, inv = np.unique(h, return_index=True, return_inverse=True)
    s, e = starts[rep], ends[rep]
    lens = e - s
    counts = np.zeros(len(rep), np.int64)
    pieces: list[tuple[np.ndarray, np.ndarray]] = []
    order = np.argsort(lens, kind="stable")
    at = 0
    while at < len(order):
        longest = max(8, int(lens[order[at]]))
        width = 8 if longest == 8 else -(-longest * 5 // 4)
        to = min(int(np.searchsorted(lens[order], width, "right")), at + max(1, STEP_CELLS // width))
        own = order[at:to]
        grid = np.minimum(s[own][:, None] + np.arange(int(lens[own].max())), len(data) - 1)
        units = np.where(np.arange(grid.shape[1]) < lens[own][:, None], data[grid], np.uint8(0))
        ids, n = viterbi(v, units, lens[own])
        counts[own] = n
        pieces.append((own, ids))
        at = to
    where = np.zeros(len(rep), np.int64)
    done = 0
    for own, ids in pieces:
        where[own] = done + np.concatenate([[0], np.cumsum(counts[own])])[:-1]
        done += len(ids)
    pool = np.concatenate([ids for _, ids in pieces])
    n = counts[inv]
    total = np.concatenate([[0], np.cumsum(n)])
    out = pool[np.repeat(where[inv] - total[:-1], n) + np.arange(total[-1])]
    return out, total[np.searchsorted(starts, offs)]


def decode(v: Vocabulary, ids: np.ndarray, offs: np.ndarray) -> K.Texts:
    """The texts of id sequences: pieces and bytes joined, the marker before each text dropped."""
    n = np.diff(v.offs)[ids] if len(ids) else np.zeros(0, np.int64)
    total = np.concatenate([[0], np.cumsum(n)])
    data = v.data[np.repeat(v.offs[:-1][ids] - total[:-1], n) + np.arange(total[-1])] if len(ids) else np.zeros(0, np.uint8)
    cut = total[offs]
    full = np.flatnonzero(np.diff(cut) > 0)
    keep = np.ones(len(data), bool)
    keep[cut[:-1][full]] = False
    return K.Texts(data[keep], cut - np.concatenate([[0], np.cumsum(np.diff(cut) > 0)]))


def _same(t: K.Texts, back: K.Texts) -> np.ndarray:
    if np.array_equal(t.offs, back.offs) and np.array_equal(t.data, back.data):
        return np.ones(t.n, bool)
    return np.array([t.raw(i) == back.raw(i) for i in range(t.n)])


def tokenize(docs: DataFrame, path: str = MODEL) -> DataFrame:
    """doc_id, ids, n_pieces, n_bytes (pieces of one byte), decoded (the text from the ids) and round_trip."""
    vocab = Vocabulary.load(path)

    def run(batches):
        for b in batches:
            for rows, t in K.blocks(b.column("text"), K.CHUNK_BYTES):
                ids, offs = encode(vocab, t)
                back = decode(vocab, ids, offs)
                same = _same(t, back)
                for i in np.flatnonzero(~same):  # two units of one block with one hash: code the text alone
                    one, _ = encode(vocab, K.Texts(t.data[t.offs[i] : t.offs[i + 1]], np.array([0, t.offs[i + 1] - t.offs[i]])))
                    ids = np.concatenate([ids[: offs[i]], one, ids[offs[i + 1] :]])
                    offs[i + 1 :] += len(one) - (offs[i + 1] - offs[i])
                    back = decode(vocab, ids, offs)
                low = np.concatenate([[0], np.cumsum(vocab.is_byte[ids])])[offs]
                text = pa.Array.from_buffers(pa.string(), t.n, [None, pa.py_buffer(back.offs.astype(np.int32).tobytes()), pa.py_buffer(back.data.tobytes())])
                yield pa.RecordBatch.from_arrays(
                    [b.column("doc_id").slice(rows.start, rows.stop - rows.start), pa.ListArray.from_arrays(pa.array(offs.astype(np.int32)), pa.array(ids.astype(np.int32))), pa.array(np.diff(offs)), pa.array(np.diff(low)), text, pa.array(_same(t, back))],
                    ["doc_id", "ids", "n_pieces", "n_bytes", "decoded", "round_trip"],
                )

    return C.texts_of(docs).mapInArrow(run, "doc_id long, ids array<int>, n_pieces long, n_bytes long, decoded string, round_trip boolean")


def op4_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = tokenize(C.table(spark, sf_dir, "documents"))
    return out.select("doc_id", "ids", "n_pieces", "n_bytes", F.sha2(F.col("decoded").cast("binary"), 256).alias("decoded_sha256"), "round_trip")
