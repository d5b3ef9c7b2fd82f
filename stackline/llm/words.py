"""Word-level caches for text kernels: texts repeat their words, so each is worked out once per worker."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from itertools import islice

import pyarrow as pa

#: Entries per cache; at about 200 bytes an entry this bounds a worker's cache to some 100 MB.
MOST = 500_000


class WordCache:
    """A bounded dictionary, filled by one call per set of new words.

    When full it keeps the half that came first: frequent words turn up early, so those are the ones kept.
    """

    def __init__(self, compute: Callable[[list[str]], list], most: int = MOST) -> None:
        self.held: dict = {}
        self.compute, self.most = compute, most

    def of(self, words: list[str]) -> dict:
        """A dictionary that holds at least these words."""
        new = list(set(words).difference(self.held))
        if new:
            if len(self.held) + len(new) > self.most:
                self.held = dict(islice(self.held.items(), self.most // 2))
                new = [w for w in set(words) if w not in self.held]
            self.held.update(zip(new, self.compute(new), strict=True))
        return self.held


def slices(batches: Iterator[pa.RecordBatch], rows: int = 256) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)
