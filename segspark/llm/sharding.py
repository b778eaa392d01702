"""Consistent placement of rows on shards through a permutation-filled lookup table.

Every shard has its own order of preference over the slots of a prime-sized table: an offset and a
step, both drawn from its name. Shards take turns, each claiming the first free slot of its order,
until the table is full, so shares differ by at most one slot for each turn, and few slots change
owner when a shard comes or goes. The table (``SLOTS`` entries, whatever the data) is broadcast; a
row's slot is a hash of its key, and its shard one lookup away.

Defined results: a null key is placed like an empty one; equal keys go to equal shards; an empty
table gives no rows; a column called ``slot`` or ``shard`` is replaced.
"""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: A prime, over a hundred times the number of shards.
SLOTS = 65_537


def fill(names: list[str], slots: int = SLOTS) -> np.ndarray:
    """Of each slot, the position in names of the shard that owns it."""
    if not names or len(set(names)) < len(names):
        raise ValueError("shards need distinct names, one at least")
    if len(names) > slots or slots < 2 or any(slots % d == 0 for d in range(2, int(slots**0.5) + 1)):
        raise ValueError("the table needs a prime size that holds all shards")
    digest = [hashlib.sha256(x.encode()).digest() for x in names]
    place = [int.from_bytes(x[:8], "little") % slots for x in digest]
    step = [int.from_bytes(x[8:16], "little") % (slots - 1) + 1 for x in digest]
    owner, free = [-1] * slots, slots
    while True:
        for shard, by in enumerate(step):
            at = place[shard]
            while owner[at] >= 0:
                at = (at + by) % slots
            owner[at], place[shard] = shard, (at + by) % slots
            free -= 1
            if not free:
                return np.array(owner, np.int32)


def place(df: DataFrame, key: str, names: list[str], slots: int = SLOTS) -> DataFrame:
    """df with slot (int) and shard (string)."""
    df = df.drop(*({"slot", "shard"} - {key}))
    owner = fill(names, slots)
    lookup = df.sparkSession.createDataFrame([(i, names[o]) for i, o in enumerate(owner.tolist())], "slot int, shard string")
    slot = F.conv(F.substring(F.md5(F.coalesce(F.col(key).cast("string"), F.lit(""))), 1, 12), 16, 10).cast("long") % slots
    return df.withColumn("slot", slot.cast("int")).join(F.broadcast(lookup), "slot").select(*df.columns, "slot", "shard")


def write(df: DataFrame, key: str, names: list[str], path: str, files: int = 4, slots: int = SLOTS) -> None:
    """One folder for each shard; rows of a shard are dealt over several files, so a hot shard is no single task."""
    placed = place(df, key, names, slots).withColumn("_part", F.pmod(F.col("slot"), F.lit(files)))
    placed.repartition("shard", "_part").drop("_part", "slot").write.partitionBy("shard").parquet(path)
