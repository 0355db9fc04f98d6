"""Chat formatting by columnar byte assembly.

Each turn becomes ``<|im_start|>ROLE\\nTEXT<|im_end|>\\n``, and a conversation
is its turns joined in order.  Rows are shuffled by conv_id and sorted by
(turn, role, text); the kernel then sees whole columns, computes the length of
every segment (header, role, newline, text, footer), their cumulative offsets,
and copies all bytes by scatter indices into one preallocated buffer per batch,
which becomes the value buffer of the Arrow output column.  No string is built.

``loss_spans`` lists the byte ranges [start, end) of assistant content (text
and footer) as start, end, start, end, ...: what a training loss covers.

Edge cases: rows without a conv_id are left out; a null role is written
``unknown``; a null text is empty; a null turn comes first; repeated rows are
repeated turns.  Control tokens inside roles or texts are broken by a blank
(``<|`` becomes ``< |``), so content cannot open or close a turn.  Other
columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common, vectext

OPEN, MIDDLE, CLOSE = b"<|im_start|>", b"\n", b"<|im_end|>\n"
_FIXED = np.frombuffer(OPEN + MIDDLE + CLOSE, np.uint8)
#: Bytes copied per step, which bounds the index arrays (8 bytes an index).
STEP = 1 << 22


def assemble(role: pa.Array, text: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Output bytes of the turns, the offset of each turn, and of each turn's text."""
    (rb, ro), (tb, to) = vectext.buffers(role), vectext.buffers(text)
    n = len(role)
    lengths = np.empty((n, 5), np.int64)
    lengths[:, 0], lengths[:, 2], lengths[:, 4] = len(OPEN), len(MIDDLE), len(CLOSE)
    lengths[:, 1], lengths[:, 3] = np.diff(ro), np.diff(to)
    source = np.empty((n, 5), np.int64)
    pool = np.concatenate([_FIXED, rb, tb])
    source[:, 0], source[:, 2], source[:, 4] = 0, len(OPEN), len(OPEN) + len(MIDDLE)
    source[:, 1], source[:, 3] = len(_FIXED) + ro[:-1], len(_FIXED) + len(rb) + to[:-1]
    flat, src = lengths.ravel(), source.ravel()
    offs = np.concatenate([[0], np.cumsum(flat)])
    out = np.empty(int(offs[-1]), np.uint8)
    lo = 0
    while lo < len(flat):
        hi = min(len(flat), max(lo + 1, int(np.searchsorted(offs, offs[lo] + STEP, "right")) - 1))
        if hi == lo + 1:
            out[offs[lo] : offs[hi]] = pool[src[lo] : src[lo] + flat[lo]]
        else:
            scatter = np.arange(offs[lo], offs[hi])
            scatter += np.repeat(src[lo:hi] - offs[lo:hi], flat[lo:hi])
            np.take(pool, scatter, out=out[offs[lo] : offs[hi]])
        lo = hi
    return out, offs[::5], offs[3::5]


def _format(batches):
    rest = None
    for b in batches:
        t = pa.Table.from_batches([b]) if rest is None else pa.concat_tables([rest, pa.Table.from_batches([b])])
        t = t.combine_chunks()
        conv = t["c"].chunk(0).to_numpy() if t.num_rows else np.empty(0, np.int64)
        new = np.flatnonzero(conv[1:] != conv[:-1]) + 1
        if not len(new):
            rest = t
            continue
        yield from _whole(t.slice(0, int(new[-1])), np.concatenate([[0], new[:-1]]))
        rest = t.slice(int(new[-1]))
    if rest is not None and rest.num_rows:
        yield from _whole(rest, np.zeros(1, np.int64))


def _whole(t: pa.Table, first: np.ndarray):
    """Format complete conversations that start at the rows ``first``."""
    t = t.combine_chunks()
    role, text = t["role"].chunk(0), t["text"].chunk(0)
    out, turns, contents = assemble(role, text)
    bounds = turns[np.append(first, t.num_rows)]
    assistant = np.flatnonzero(np.asarray(pa.compute.equal(role, "assistant")))
    spans = np.stack([contents[assistant], turns[assistant + 1] - 1], 1)
    owner = np.searchsorted(first, assistant, "right") - 1
    spans -= bounds[owner][:, None]
    size = np.bincount(owner, minlength=len(first)) * 2
    lists = pa.LargeListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(size)])), pa.array(spans.ravel())).cast(pa.list_(pa.int64()))
    texts = pa.Array.from_buffers(pa.large_string(), len(first), [None, pa.py_buffer(bounds), pa.py_buffer(out)])
    if len(out) < 1 << 31:
        texts = texts.cast(pa.string())
    ids = t["c"].chunk(0).take(pa.array(first))
    n = np.diff(np.append(first, t.num_rows)).astype(np.int32)
    yield pa.record_batch([ids, pa.array(n), texts, pa.array(np.diff(bounds)), lists], names=["conv_id", "n_turns", "text", "n_bytes", "loss_spans"])


def format_chats(turns: DataFrame, conv_id: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    """(conv_id, n_turns, text, n_bytes, loss_spans), one row per conversation."""
    safe = lambda c: F.replace(c, F.lit("<|"), F.lit("< |"))
    rows = turns.where(F.col(conv_id).isNotNull()).select(
        F.col(conv_id).cast("long").alias("c"), F.col(turn).alias("n"),
        safe(F.coalesce(role, F.lit("unknown"))).alias("role"), safe(F.coalesce(text, F.lit(""))).alias("text"),
    )
    return rows.repartition("c").sortWithinPartitions("c", "n", "role", "text").mapInArrow(
        common.lean(_format), "conv_id long, n_turns int, text string, n_bytes long, loss_spans array<long>"
    )


SQL = """
WITH safe AS (
  SELECT conv_id, turn, replace(coalesce(role, 'unknown'), '<|', '< |') AS role, replace(coalesce(text, ''), '<|', '< |') AS body
  FROM conversations WHERE conv_id IS NOT NULL
), placed AS (
  SELECT *, '<|im_start|>' || role || chr(10) || body || '<|im_end|>' || chr(10) AS piece,
    row_number() OVER (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role, body) AS k FROM safe
), ends AS (
  SELECT *, sum(strlen(piece)) OVER (PARTITION BY conv_id ORDER BY k) AS stop FROM placed
)
SELECT conv_id, count(*)::INT AS n_turns, string_agg(piece, '' ORDER BY k) AS text, sum(strlen(piece))::BIGINT AS n_bytes,
  coalesce(string_agg((stop - strlen(body) - 11)::BIGINT::VARCHAR || '-' || (stop - 1)::BIGINT::VARCHAR, ',' ORDER BY k) FILTER (role = 'assistant'), '') AS loss_spans
FROM ends GROUP BY conv_id
"""


def query(spark, sf_dir):
    """Spans as ``start-end`` text, so that the SQL result compares as plain values."""
    spans = F.expr("array_join(transform(sequence(0, size(loss_spans) div 2 - 1), i -> concat(loss_spans[2 * i], '-', loss_spans[2 * i + 1])), ',')")
    chats = format_chats(common.load(spark, sf_dir, "conversations"))
    return chats.withColumn("loss_spans", F.when(F.size("loss_spans") == 0, "").otherwise(spans))
