"""Functions on the JVM for work that goes id by id, which arrays of numpy do many times slower.

Their Java source is compiled once an application by the compiler that Spark brings along for its own generated code; the classes
go to executors as a jar. No compiler is needed on any machine, and executors need nothing but the driver.
"""

from __future__ import annotations

import atexit
import pkgutil
import shutil
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

DOCS = "array<struct<doc_id: bigint, place: int, first: bigint, n_tokens: bigint, ids_crc32: bigint, ids: binary>>"
FUNCTIONS = {"trigrid_write_segment": ("trigrid.SegmentWriter", "binary"), "trigrid_read_segment": ("trigrid.SegmentReader", DOCS)}
_loaders: dict = {}


def _loader(spark: SparkSession):
    """The driver's class loader of the compiled functions, whose jar executors have been told of."""
    app = spark.sparkContext.applicationId
    if app not in _loaders:
        compiler = spark._jvm.org.codehaus.janino.SimpleCompiler()
        compiler.setParentClassLoader(spark._jvm.org.apache.spark.util.Utils.getContextOrSparkClassLoader())
        compiler.cook(pkgutil.get_data(__package__, "SegmentCoder.java").decode())
        path = Path(tempfile.mkdtemp(prefix="trigrid-jar-")) / "trigrid-segments.jar"
        atexit.register(shutil.rmtree, path.parent, ignore_errors=True)
        with zipfile.ZipFile(path, "w") as jar:
            for name, code in dict(compiler.getBytecodes()).items():
                jar.writestr(name.replace(".", "/") + ".class", bytes(code))
        spark._jsc.addJar(str(path))
        _loaders[app] = compiler.getClassLoader()
    return _loaders[app]


def register(spark: SparkSession) -> None:
    """The functions trigrid_write_segment and trigrid_read_segment, once in each session."""
    if not spark.catalog.functionExists("trigrid_read_segment"):
        for name, (cls, result) in FUNCTIONS.items():
            kind = spark._jvm.org.apache.spark.sql.types.DataType.fromDDL(result)
            spark._jsparkSession.udf().register(name, _loader(spark).loadClass(cls).newInstance(), kind)
