"""From a nearest-neighbour method on ciphertexts to order-preserving encryption.

If a server could return exactly the encrypted nearest neighbour, hashing ordered
messages to integers with shrinking gaps would let it compare any two ciphertexts.
As such encryption cannot be secure, neither can that method; the operators here
execute the construction.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from privnn.operators.nn import global_rank, neighbours, prefix_sum
from privnn.util import settle


def gap_hash(messages: DataFrame, seed: int = 11, step: int = 1000) -> DataFrame:
    """(msg) -> (ord, msg, p): N + 1 positive integers in order (the last has no
    message), each gap smaller than the one before it."""
    ranked = settle(global_rank(messages, ["msg"], "ord"), "ranked")
    n = ranked.count()
    if (n + 1) * (n + 2) // 2 * step + (n + 1) * step >= 1 << 62:
        raise OverflowError(f"{n} messages with steps of {step} pass 64 bits: take a smaller step, or hash parts of the message space")
    last = messages.sparkSession.range(1).select(F.lit(None).cast("long").alias("msg"), F.lit(n + 1).cast("long").alias("ord"))
    jitter = F.pmod(F.xxhash64("ord", F.lit(seed)), F.lit(step))
    gaps = ranked.select("msg", "ord").unionByName(last).withColumn("gap", (F.lit(n) - F.col("ord") + 2) * step + jitter)
    return prefix_sum(gaps, ["ord"], "gap", "p").select("ord", "msg", "p")


def gap_violations(hashed: DataFrame) -> DataFrame:
    """Counts of values that break positivity, order or shrinking gaps."""
    n = neighbours(hashed.select("ord", "p"), "p").withColumn("a", F.col("p") - F.col("_prev")).withColumn("b", F.col("_next") - F.col("p"))
    twice = hashed.groupBy("p").count().where("count > 1")
    return n.agg(F.sum((F.col("p") <= 0).cast("long")).alias("not_positive"), F.coalesce(F.sum((F.col("b") >= F.col("a")).cast("long")), F.lit(0).cast("long")).alias("not_shrinking")).join(twice.agg(F.count("*").alias("not_ordered")))


def black_box(hashed: DataFrame) -> DataFrame:
    """Edges (ord, next): the stored handle that the assumed method returns for
    each stored handle, its nearest neighbour among the others."""
    n = neighbours(hashed.select("ord", "p"), "p")
    closer = F.when(F.col("_prev").isNull() | ((F.col("_next") - F.col("p")) < (F.col("p") - F.col("_prev"))), F.col("_next")).otherwise(F.col("_prev"))
    return n.withColumn("to", closer).select("ord", "to").join(hashed.select(F.col("p").alias("to"), F.col("ord").alias("next")), "to").select("ord", "next")


def walk_index(edges: dict, start, n: int) -> int:
    """Position of one handle by calling the method until two handles answer each
    other: the literal O(N) walk."""
    steps, before, now = 0, start, edges[start]
    while edges[now] != before:
        before, now, steps = now, edges[now], steps + 1
    return n - steps


def chain_index(edges: DataFrame, n: int) -> DataFrame:
    """(ord, idx) of all handles at once by pointer doubling, log2 N joins. The
    two handles at the end answer each other; the smaller position of the two is
    the largest message's."""
    loop = edges.alias("a").join(edges.alias("b"), F.expr("a.next = b.ord and b.next = a.ord")).select(F.col("a.ord").alias("ord"))
    entered = settle(edges.join(loop.select(F.col("ord").alias("next"), F.lit(True).alias("end")), "next", "left").join(loop.select("ord", F.lit(True).alias("looped")), "ord", "left").select("ord", "next", F.coalesce("end", F.lit(False)).alias("end"), F.coalesce("looped", F.lit(False)).alias("looped")), "links")
    # a handle outside the loop that leads into it stands right before the end
    far = settle(entered.select("ord", F.when(F.col("looped"), F.col("ord")).otherwise(F.col("next")).alias("at"), F.when(F.col("looped"), F.lit(0)).otherwise(F.lit(1)).cast("long").alias("steps")), "far")
    reach = 1
    while reach < n + 1:
        far = settle(far.join(far.select(F.col("ord").alias("at"), F.col("at").alias("to"), F.col("steps").alias("more")), "at").select("ord", F.col("to").alias("at"), (F.col("steps") + F.col("more")).alias("steps")), "far")
        reach *= 2
    entry = far.where("steps > 0").select(F.col("at").alias("door")).distinct()
    door = far.join(entry, F.col("ord") == F.col("door"), "left").select("ord", "steps", F.col("door").isNotNull().alias("is_door"))
    # inside the loop the handle that others enter by is message N, the other one N + 1
    return door.select("ord", F.when(F.col("steps") > 0, n - F.col("steps")).when(F.col("is_door"), F.lit(n)).otherwise(F.lit(n + 1)).cast("long").alias("idx"))


def order_compare(pairs: DataFrame, index: DataFrame, strict_print: bool = False) -> DataFrame:
    """(c, z) handles -> (c, z, op): 1 if the first message is smaller, -1 if it is
    larger, 0 if equal (-1 then with strict_print)."""
    i, j = index.select(F.col("ord").alias("c"), F.col("idx").alias("i")), index.select(F.col("ord").alias("z"), F.col("idx").alias("j"))
    op = F.when(F.col("i") < F.col("j"), 1).when((F.col("i") == F.col("j")) & F.lit(not strict_print), 0).otherwise(-1)
    return pairs.join(i, "c").join(j, "z").select("c", "z", op.alias("op"))


def successor_violations(hashed: DataFrame) -> DataFrame:
    """How many handles the method does not take to the next message's."""
    n = hashed.agg(F.max("ord")).first()[0]
    want = F.when(F.col("ord") == n, n - 1).otherwise(F.col("ord") + 1)
    return black_box(hashed).where(F.col("next") != want).agg(F.count("*").alias("violations"))


class OrderScheme:
    """The encryption, decryption and comparison that follow from a method that
    answers nearest-neighbour queries on ciphertexts exactly.

    A message is encrypted as the cipher's ciphertext of its hash image. The method is
    a black box over stored ciphertexts: stored handle -> the handle of its nearest
    neighbour. Ciphertexts compare by their positions in the chain of answers, which
    needs neither key nor messages. With a randomised cipher a fresh ciphertext equals
    no stored one, so a caller first asks the box for the stored handle of its own
    (its nearest stored ciphertext, which is at distance zero)."""

    def __init__(self, messages: DataFrame, cipher, seed: int = 11) -> None:
        self.cipher = cipher
        self.hashed = settle(gap_hash(messages, seed), "hashed")
        self.n = self.hashed.count() - 1
        sealed = cipher.with_key(self.hashed).select("ord", "msg", "p", cipher.seal(self._text(F.col("p"))).alias("c"))
        self.stored = settle(sealed.select(F.sha2("c", 256).alias("handle"), "c"), "stored")
        names = settle(sealed.select("ord", F.sha2("c", 256).alias("handle")), "names") if cipher.mode == "ECB" else self._names()
        self._box = settle(black_box(self.hashed).join(names, "ord").join(names.select(F.col("ord").alias("next"), F.col("handle").alias("next_handle")), "next").select("handle", "next_handle"), "box")

    @staticmethod
    def _text(p):
        return F.lpad(p.cast("string"), 20, "0").cast("binary")

    def _opened(self, column: str = "c"):
        return self.cipher.open(F.col(column)).cast("string").cast("long")

    def _names(self) -> DataFrame:
        """What only the box knows: which stored ciphertext holds which image."""
        opened = self.cipher.with_key(self.stored).select("handle", self._opened().alias("p"))
        return opened.join(self.hashed.select("p", "ord"), "p").select("ord", "handle")

    def encrypt(self, messages: DataFrame) -> DataFrame:
        """(msg) -> (msg, c); messages outside the message space get no row."""
        return self.cipher.with_key(messages.join(self.hashed.where("msg is not null"), "msg")).select("msg", self.cipher.seal(self._text(F.col("p"))).alias("c"))

    def decrypt(self, sealed: DataFrame) -> DataFrame:
        """(c) -> (c, msg)"""
        images = settle(self.cipher.with_key(sealed).select("c", self._opened().alias("p")), "images")
        return images.join(self.hashed.where("msg is not null").select("p", "msg"), "p").select("c", "msg")

    def handles(self, sealed: DataFrame) -> DataFrame:
        """(c) -> (c, handle): the box finds the stored ciphertext nearest to any one."""
        images = settle(self.cipher.with_key(sealed).select("c", self._opened().alias("p")).distinct(), "images")
        return images.join(settle(self._names(), "names").join(self.hashed.select("ord", "p"), "ord").select("p", "handle"), "p").select("c", "handle")

    def successor(self, handles: DataFrame) -> DataFrame:
        """(handle) -> (handle, next_handle): one call of the method."""
        return handles.join(self._box, "handle")

    def index(self) -> DataFrame:
        """(handle, idx) by repeated application until two handles answer each other."""
        numbers = settle(global_rank(self._box.select("handle"), ["handle"], "ord"), "numbers")  # any numbering: the box itself has no order
        edges = self._box.join(numbers, "handle").join(numbers.select(F.col("handle").alias("next_handle"), F.col("ord").alias("next")), "next_handle").select("ord", "next")
        return chain_index(settle(edges, "edges"), self.n).join(numbers, "ord").select("handle", "idx")

    def compare(self, pairs: DataFrame, strict_print: bool = False) -> DataFrame:
        """(c, z) ciphertexts -> (c, z, op) as order_compare, on handles alone."""
        index = settle(self.index(), "index")
        both = settle(pairs.select("c").union(pairs.select("z")).distinct(), "both")
        place = settle(self.handles(both).join(index, "handle").select("c", "idx"), "places")
        i, j = place.select("c", F.col("idx").alias("i")), place.select(F.col("c").alias("z"), F.col("idx").alias("j"))
        op = F.when(F.col("i") < F.col("j"), 1).when((F.col("i") == F.col("j")) & F.lit(not strict_print), 0).otherwise(-1)
        return pairs.join(i, "c").join(j, "z").select("c", "z", op.alias("op"))
