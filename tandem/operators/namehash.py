"""users' names hashed into chained buckets, and look-ups."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

LEFT, RIGHT, SEED = 5, 2, 7
_MASK = (1 << 32) - 1


def name_hash(name: Column, table_size: int, seed: int = SEED, left: int = LEFT, right: int = RIGHT) -> Column:
    """Shift, add and xor over the characters, 32 bits kept at each step,
    then the remainder by the table's size."""
    start = F.lit(seed).cast("long")
    step = lambda h, c: h.bitwiseXOR((F.shiftleft(h, left) + F.shiftright(h, right) + F.ascii(c)).bitwiseAND(F.lit(_MASK)))
    return (F.aggregate(F.split(name, ""), start, step) % table_size).cast("int")


def table_size(users: int) -> int:
    """The next prime from a quarter of the users on."""
    n = max(2, -(-users // 4))
    while any(n % p == 0 for p in range(2, int(n**0.5) + 1)):
        n += 1
    return n


def chains(membership: DataFrame, size: int, **options) -> DataFrame:
    """(bucket, chain); a chain lists its names in order, the array standing
    for the pointers. size is at least a quarter of the users, so chains are short."""
    rows = membership.withColumn("bucket", name_hash(F.col("user"), size, **options))
    listed = rows.groupBy("bucket").agg(F.array_sort(F.collect_list(F.struct(F.col("user").alias("key"), "community"))).alias("chain"))
    return listed.select("bucket", F.transform("chain", lambda e, i: F.struct((i + 1).alias("pos"), e["key"].alias("key"), e["community"].alias("community"))).alias("chain"))


def lookup(users: DataFrame, buckets: DataFrame, size: int, **options) -> DataFrame:
    """(user, community, compared): to the bucket, then along its chain."""
    hashed = users.withColumn("bucket", name_hash(F.col("user"), size, **options)).join(buckets, "bucket")
    hit = F.filter("chain", lambda e: e["key"] == F.col("user"))
    return hashed.select(*users.columns, F.get(hit, F.lit(0))["community"].alias("community"), F.coalesce(F.get(hit, F.lit(0))["pos"], F.size("chain")).alias("compared")).filter("community is not null")


def lookup_scan(users: DataFrame, membership: DataFrame) -> DataFrame:
    """Without the table: community by community, name by name. compared is
    the number of names before and with the one that is met."""
    listed = membership.groupBy("community").agg(F.array_sort(F.collect_list("user")).alias("names"))
    pairs = users.crossJoin(listed).filter(F.array_contains("names", F.col("user")))
    before = membership.groupBy("community").agg(F.count(F.lit(1)).alias("n"))
    earlier = before.alias("x").join(before.alias("y"), F.col("y.community") < F.col("x.community"), "left").groupBy(F.col("x.community").alias("community")).agg(F.coalesce(F.sum("y.n"), F.lit(0)).alias("before"))
    return pairs.join(earlier, "community").select(*users.columns, "community", (F.col("before") + F.array_position("names", F.col("user"))).alias("compared"))


def lookup_join(users: DataFrame, membership: DataFrame) -> DataFrame:
    """The engine's own hashed relation (broadcast only if small)."""
    return users.join(membership, "user")


def chain_stats(buckets: DataFrame, size: int) -> DataFrame:
    """Load, chain lengths, mean comparisons of a hit, and chi-square of the
    bucket sizes against an even spread."""
    n = F.size("chain")
    even = F.sum("n") / size
    rows = buckets.select(n.cast("long").alias("n"))
    return rows.agg(
        F.sum("n").alias("users"),
        F.count(F.lit(1)).alias("used"),
        F.max("n").alias("longest"),
        (F.sum("n") / size).alias("load"),
        (F.sum(F.col("n") * (F.col("n") + 1) / 2) / F.sum("n")).alias("compared"),
        (F.sum(F.col("n") * F.col("n")) / even - F.sum("n")).alias("chi_square"),
    )


def space_cost(items: int, k: int, users: int) -> int:
    """Entries of the vectors and of the table."""
    return items * k + users
