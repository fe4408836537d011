"""The trusted side's book: keys, the crypto schema, and set-up of encrypted tables."""

from __future__ import annotations

import hashlib
import json
import uuid
from dataclasses import asdict, dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from veil import ids, keys, maskprod, masksum, properties
from veil.baselines import elgamal, paillier
from veil.ids import RID, ROW_BITS

#: order domains up to 2**14 values are looked up in a broadcast table of codes; larger ones are computed for each row
CODED_BITS = 14
#: big integers and computed order codes take some hundred microseconds a value: tasks get so many rows at most
TASK_ROWS = 1 << 14
SCHEMES = ("public", "sum", "prod", "det", "ord", "search", "paillier", "elgamal")


@dataclass(frozen=True)
class Spec:
    """What a column is encrypted under. domain: columns that are compared share it. bits and offset: of Ord."""

    schemes: tuple[str, ...]
    domain: str = ""
    bits: int = 0
    offset: int = 0
    kind: str = "bigint"


def _slow(spec: Spec) -> bool:
    return not {"paillier", "elgamal"}.isdisjoint(spec.schemes) or "ord" in spec.schemes and spec.bits > CODED_BITS


@dataclass
class EncryptedTable:
    name: str
    path: str
    specs: dict[str, Spec]
    anon: dict[str, str] = field(default_factory=dict)  # "column/scheme" to the name in the cloud
    ordinals: dict[str, int] = field(default_factory=dict)  # column to its id block
    rows: int = 0
    nullable: frozenset = frozenset()  # columns that have nulls, which the cloud sees anyway

    def rid(self) -> str:
        return f"{RID}_{self.name}"


class Vault:
    """Keys and the crypto schema. Nothing in here goes to the cloud but what its methods return."""

    def __init__(self, master: bytes | None = None, paillier_bits: int = 512):
        self.master = master or keys.generate()
        self.tables: dict[str, EncryptedTable] = {}
        self.ledger = ids.IdLedger()
        self.columns = 0
        self.paillier_bits, self._paillier, self._elgamal = paillier_bits, None, None

    @property
    def paillier(self):
        if self._paillier is None:
            self._paillier = paillier.generate(self.paillier_bits)
        return self._paillier

    @property
    def elgamal(self):
        if self._elgamal is None:
            self._elgamal = elgamal.generate(self.paillier_bits)
        return self._elgamal

    def key(self, scheme: str, domain: str = "") -> bytes:
        return keys.derive(self.master, f"{scheme}/{domain}")

    def block(self, table: str, column: str) -> int:
        return self.tables[table].ordinals[column] << ROW_BITS

    def anonymous(self, table: str, column: str, scheme: str) -> str:
        return "c" + hashlib.sha256(self.key("name") + f"{table}/{column}/{scheme}".encode()).hexdigest()[:12]

    # set-up -------------------------------------------------------------------------------------------------------

    def encrypted(self, value: Column, spec: Spec, scheme: str, identifier: Column | None = None, row: Column | None = None) -> Column:
        if scheme == "public":
            return value
        if scheme == "sum":
            return masksum.masked(value, identifier, self.key("sum"))
        if scheme == "prod":
            return maskprod.masked(value, identifier, self.key("prod"))
        if scheme == "det":
            return properties.det(value, self.key("det", spec.domain))
        if scheme == "ord":
            return properties.order(value + spec.offset, self.key("ord", spec.domain), spec.bits)
        if scheme == "search":
            return properties.search(value, row, self.key("search", spec.domain))
        if scheme == "paillier":
            return paillier.encrypt_udf(self.paillier)(value.cast("bigint"))
        if scheme == "elgamal":
            return F.when(value.isNotNull(), elgamal.encrypt_udf(self.elgamal)(value.cast("bigint")))
        raise ValueError(scheme)

    def encrypt_table(self, df: DataFrame, name: str, specs: dict[str, Spec], path: str, cluster_by: tuple[str, ...] = (), trusted: str | None = None) -> EncryptedTable:
        """Encrypts df's columns as specified, under new names, into path. One narrow job over numbered files.

        trusted: a folder that the cloud doesn't see, for plain rows while they are numbered; they go in any case.

        cluster_by: sorts within range partitions first, so that rows which queries take together have consecutive ids.
        """
        for column, spec in specs.items():
            if bad := set(spec.schemes) - set(SCHEMES):
                raise ValueError(f"{column}: {bad}")
        spark = df.sparkSession
        df = df.select(*specs)
        if cluster_by:
            df = df.repartitionByRange(*cluster_by).sortWithinPartitions(*cluster_by)
        trusted = trusted or f"{path.rstrip('/')}-trusted"
        try:
            df.write.mode("overwrite").parquet(f"{trusted}/{name}")  # ids follow from files and places
            return self._encrypted(spark, spark.read.parquet(f"{trusted}/{name}"), name, specs, path)
        finally:
            folder = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(trusted)
            folder.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(folder, True)

    def _encrypted(self, spark: SparkSession, plain: DataFrame, name: str, specs: dict[str, Spec], path: str) -> EncryptedTable:
        rows, *known = plain.agg(F.count(F.lit(1)), *(F.count(c) for c in specs)).first()
        numbered, _ = ids.numbered(plain, self.ledger.reserve(name, rows))
        if rows > TASK_ROWS and any(map(_slow, specs.values())):
            numbered = numbered.repartitionByRange(-(-rows // TASK_ROWS), RID).sortWithinPartitions(RID)
        table = EncryptedTable(name, f"{path}/cloud", specs, rows=rows, nullable=frozenset(c for c, n in zip(specs, known, strict=True) if n < rows))
        out = [F.col(RID).alias(table.rid())]
        for column, spec in specs.items():
            self.columns += 1
            table.ordinals[column] = self.columns
            if "prod" in spec.schemes and "sum" in spec.schemes and self.key("sum") == self.key("prod"):
                raise ValueError("one key for two schemes")
            identifier = F.col(RID) + (self.columns << ROW_BITS)
            for scheme in spec.schemes:
                if scheme == "ord" and spec.bits <= CODED_BITS:
                    codes = self.codes(spark, spec, f"{path}/codes-{self.columns}")
                    anon = table.anon[f"{column}/ord"] = self.anonymous(name, column, "ord")
                    numbered = numbered.join(F.broadcast(codes.select(F.col("value").alias(f"veil_{column}"), F.col("code").alias(anon))), F.col(column) == F.col(f"veil_{column}"), "left")
                    checked = F.when(F.col(column).isNull() | F.col(anon).isNotNull(), F.col(anon)).otherwise(F.raise_error(F.lit(f"{column}: outside the order domain")))
                    out.append(checked.alias(anon))
                    continue
                anon = table.anon[f"{column}/{scheme}"] = self.anonymous(name, column, scheme)
                out.append(self.encrypted(F.col(column), spec, scheme, identifier, F.col(RID)).alias(anon))
        numbered.select(*out).write.mode("overwrite").parquet(table.path)
        self.tables[name] = table
        return table

    def codes(self, spark: SparkSession, spec: Spec, path: str) -> DataFrame:
        """(value, code) of a whole small order domain: 2**bits rows at most, so it may be broadcast."""
        if not 1 <= spec.bits <= CODED_BITS:
            raise ValueError("too large a domain for a table of codes")
        values = spark.range(0, 1 << spec.bits, numPartitions=4).select((F.col("id") - spec.offset).alias("value"))
        values.select("value", self.encrypted(F.col("value"), spec, "ord").alias("code")).write.mode("overwrite").parquet(path)
        return spark.read.parquet(path)

    # queries ------------------------------------------------------------------------------------------------------

    def literals(self, spark: SparkSession, wanted: list[tuple[object, Spec, str]]) -> list:
        """Ciphertexts of constants, made in a job of the trusted side; only they enter the cloud's plan."""
        if not wanted:
            return []
        made = []
        for i, (value, spec, scheme) in enumerate(wanted):
            key = self.key("search", spec.domain) if scheme == "search" else None
            made.append((properties.trapdoor(F.lit(value), key) if key else self.encrypted(F.lit(value), spec, scheme)).alias(f"l{i}"))
        row = spark.range(1).select(*made).first()
        return [bytes(v) if isinstance(v, (bytes, bytearray)) else v for v in row]

    def plain(self, column: Column, spec: Spec, scheme: str, identifier: Column | None = None) -> Column:
        """The column of a fresh ciphertext in plain."""
        if scheme == "public":
            return column
        if scheme == "det":
            return properties.undet(column, self.key("det", spec.domain), spec.kind)
        if scheme == "ord":
            return properties.unorder(column, self.key("ord", spec.domain), spec.bits) - spec.offset
        if scheme == "sum":
            key = self.key("sum")
            return masksum.sub64(column, masksum.telescoped(identifier, key))
        if scheme == "prod":
            key = self.key("prod")
            e = F.pmod(maskprod.prf_exponent(identifier + 1, key) - maskprod.prf_exponent(identifier, key), F.lit(maskprod.Q))
            return maskprod.signed(maskprod.mulmod(column, maskprod.generator_power(e)))
        if scheme == "paillier":
            return paillier.decrypt_udf(self.paillier)(column)
        if scheme == "elgamal":
            return elgamal.decrypt_udf(self.elgamal)(column)
        raise ValueError(scheme)

    def crypto_schema(self, spark: SparkSession) -> DataFrame:
        rows = [
            (t.name, *key.split("/"), anon, t.specs[key.split("/")[0]].domain, t.ordinals[key.split("/")[0]] << ROW_BITS)
            for t in self.tables.values()
            for key, anon in t.anon.items()
        ]
        return spark.createDataFrame(rows, "table string, column string, scheme string, anon_name string, key_domain string, id_base bigint")

    def save(self, path: str) -> None:
        """The crypto schema and ledger, without the master key, as JSON on the trusted side."""
        with open(path, "w") as f:
            json.dump({"tables": {k: asdict(t) | {"nullable": sorted(t.nullable)} for k, t in self.tables.items()}, "ledger": self.ledger.next, "columns": self.columns, "id": uuid.uuid4().hex}, f)


def _commands(plan) -> bytes:
    """The pickled functions of a logical plan's Python nodes and expressions."""
    out: list[bytes] = []

    def walk_expression(e) -> None:
        if e.getClass().getSimpleName().startswith("Python") and hasattr(e, "func"):
            raw = e.func().command().mkString(",")
            out.append(bytes(int(x) & 255 for x in raw.split(",")) if raw else b"")
        each(e.children(), walk_expression)

    def each(seq, f) -> None:
        for i in range(seq.size()):
            f(seq.apply(i))

    def walk(p) -> None:
        each(p.expressions(), walk_expression)
        each(p.children(), walk)

    walk(plan)
    return b"|".join(out)


def has_secret(df: DataFrame, vault: Vault) -> bool:
    """Whether a plan holds a key, in its text or in the closures of its Python functions: an audit of what goes to the cloud."""
    plan = df._jdf.queryExecution()
    text, code = plan.toString().lower(), _commands(plan.analyzed())
    secrets = [vault.master, *(vault.key(s, d) for s in ("sum", "prod", "name") for d in ("",))]
    secrets += [vault.key(s, spec.domain) for t in vault.tables.values() for spec in t.specs.values() for s in ("det", "ord", "search")]
    return any(k.hex() in text or str(list(k)) in text or k in code for k in secrets)
