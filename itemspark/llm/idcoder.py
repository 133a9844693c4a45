"""The id coder of ``IdCoder.java`` as two functions of binary columns.

Coding is one decision after another, so it is neither vectorised nor a SQL expression; in Python
it would cost far more than all other work together. The source is compiled by the compiler that Spark itself
uses for generated code, and sent to the executors as a jar, once for each application.
"""

from __future__ import annotations

import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import BinaryType

#: Ids of an independently reset block, and of a group of blocks with one code tree.
BLOCK, GROUP = 1 << 14, 1 << 18
SOURCE = Path(__file__).with_name("IdCoder.java")
_loaders: dict = {}


def _loader(spark: SparkSession):
    """The driver's loader of the compiled classes; they are sent to the executors first."""
    context = spark.sparkContext
    app = context.applicationId
    if app not in _loaders:
        compiler = context._jvm.org.codehaus.janino.SimpleCompiler()
        compiler.cook(SOURCE.read_text("utf-8"))
        made = compiler.getBytecodes()
        # the driver's own folder: Spark serves the jar from there
        jar = Path(tempfile.mkdtemp()) / "id_coder.jar"
        with zipfile.ZipFile(jar, "w") as z:
            for name in made:
                z.writestr(f"{name.replace('.', '/')}.class", bytes(made[name]))
        context._jsc.addJar(str(jar))
        _loaders[app] = compiler.getClassLoader()
    return _loaders[app]


def coder(spark: SparkSession, kind: str):
    """An ``Encode`` or ``Decode`` object; ``call`` runs it on the driver."""
    return _loader(spark).loadClass(f"itemspark.IdCoder${kind}").newInstance()


def _function(spark: SparkSession, kind: str, column: str) -> Column:
    name = f"itemspark_id_{kind.lower()}"
    binary = spark.sparkContext._jvm.org.apache.spark.sql.types.DataType.fromJson(BinaryType().json())
    spark._jsparkSession.udf().register(name, coder(spark, kind), binary)
    return F.call_udf(name, F.col(column))


def encode(spark: SparkSession, column: str) -> Column:
    """A coded group for little-endian 16-bit ids."""
    return _function(spark, "Encode", column)


def decode(spark: SparkSession, column: str) -> Column:
    return _function(spark, "Decode", column)
