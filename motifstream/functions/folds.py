"""Folds over ordered partitions, as batch functions: what a one-pass method keeps, and nothing else."""

from __future__ import annotations

import numpy as np
import pyarrow as pa

from .hashing import PRIME, coefficients


def list_probes(reps: int, seed: int):
    """Folds adjacency lists that lie together, in order, in a partition: three counters per probe for the current list alone, and one sum per probe."""
    names = [[np.array(coefficients(seed, p, r), np.int64) for r in range(reps)] for p in ("alpha", "beta")]

    def sign(x, c):
        h = (((c[3] * x + c[2]) % PRIME * x + c[1]) % PRIME * x + c[0]) % PRIME
        return 2 * (h % 2) - 1

    def run(batches):
        sums, open_list, state = [0] * reps, None, np.zeros((reps, 3), np.int64)

        def close():
            for r in range(reps):
                a, b, c = state[r].tolist()
                sums[r] += a * b - c
            state[:] = 0

        for batch in batches:
            src, x = batch.column(0).to_numpy(), batch.column(1).to_numpy().astype(np.int64)
            if not len(src):
                continue
            heads = np.flatnonzero(np.concatenate([[True], src[1:] != src[:-1]]))
            signs = [(sign(x, names[0][r]), sign(x, names[1][r])) for r in range(reps)]
            added = np.stack([np.stack([np.add.reduceat(v, heads) for v in (one, two, one * two)], axis=1) for one, two in signs], axis=1)
            for i, vertex in enumerate(src[heads].tolist()):
                if open_list is not None and vertex != open_list:
                    close()
                open_list = vertex
                state += added[i]
        close()
        yield pa.RecordBatch.from_arrays([pa.array(range(reps), pa.int32()), pa.array([str(s) for s in sums], pa.string())], ["rep", "s"])

    return run
