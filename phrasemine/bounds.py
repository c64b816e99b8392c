"""Upper bounds of confidence, and the supports they rest on. Denominators are supports over all of D."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .encoding import WIDTH, Trie, rows_of


def linked(numbered: DataFrame, min_len: int = 1, parts: int = 1) -> DataFrame:
    """The dictionary(pid, key, len, sup_global, ...) with `mds`: the least global support among frequent phrases of at least min_len
    items that begin with the phrase, itself included; null where there is none (such a prefix can be cut); and `parent`: the
    number of the phrase without its last item, -1 for items. Phrases with one first item meet in one task."""
    names = numbered.columns

    def run(rows: pa.Table) -> pa.Table:
        rows = rows.select(names)
        pid, sup, keys = rows.column("pid").to_numpy(), rows.column("sup_global").to_numpy(), rows_of(rows.column("key"))
        trie, never = Trie(keys), np.iinfo(np.int64).max
        mds, parent = np.full(rows.num_rows, never), np.full(rows.num_rows, -1)
        for n in range(len(trie.edges) - 1, 0, -1):
            at = trie.row[n]
            mds[at] = np.minimum(mds[at], sup[at] if n >= min_len else never)
            if n > 1:
                above = trie.row[n - 1][trie.above[n]]
                np.minimum.at(mds, above, mds[at])
                parent[at] = pid[above]
        return rows.append_column("mds", pa.array(mds, mask=mds == never)).append_column("parent", pa.array(parent))

    bucket = F.pmod(F.xxhash64(F.substring("key", 1, WIDTH)), F.lit(parts))
    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in numbered.schema.fields) + ", mds long, parent long"
    return numbered.withColumn("_bucket", bucket).groupBy("_bucket").applyInArrow(run, schema)


def forward_ub(n_subset: int | Column, sup_global: Column) -> Column:
    return F.least(F.lit(1.0), F.lit(n_subset).cast("double") / sup_global)


def item_ub(n_subset: int | Column, mds: Column) -> Column:
    return F.least(F.lit(1.0), F.lit(n_subset).cast("double") / mds)


def subtree_ub(sup_local: Column, mds: Column) -> Column:
    return F.least(F.lit(1.0), sup_local.cast("double") / mds)
