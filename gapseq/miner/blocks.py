"""Arrow plumbing that the strategies share: blocks of sequences in, counted patterns out."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import pyarrow as pa

from gapseq.kernel import Block, Pattern, block_of
from gapseq.miner.planner import Job
from gapseq.pattern import decoded

COUNTS = "elements array<array<string>>, support_count bigint"
KIND = pa.list_(pa.list_(pa.string()))
#: Sequences of one block; a task takes its partition block after block.
BLOCK_ROWS = 50_000


def block(table: pa.Table, job: Job) -> Block:
    seqs = table.column("seq").combine_chunks()
    seqs = pa.concat_arrays(seqs.chunks) if isinstance(seqs, pa.ChunkedArray) else seqs
    return block_of(seqs, table.column("weight").to_numpy(), list(job.items))


def blocks(parts: Iterable[pa.RecordBatch], job: Job, rows: int = BLOCK_ROWS) -> Iterator[Block]:
    """Blocks of at least rows sequences, so that none is much smaller than the others; the last takes the rest."""
    held: list[pa.RecordBatch] = []
    n = 0
    ready: list[pa.RecordBatch] | None = None
    for part in parts:
        held.append(part)
        n += part.num_rows
        if n >= rows:
            if ready:
                yield block(pa.Table.from_batches(ready), job)
            ready, held, n = held, [], 0
    rest = (ready or []) + held
    if rest:
        yield block(pa.Table.from_batches(rest), job)


def counted(found: Iterable[tuple[Pattern, int]], job: Job) -> pa.RecordBatch:
    rows = list(found)
    return pa.RecordBatch.from_arrays([pa.array([decoded(p, job.items) for p, _ in rows], KIND), pa.array([n for _, n in rows], pa.int64())], ["elements", "support_count"])
