"""The sliding-window methods as JVM code, compiled by Spark's own compiler and shipped as a jar of the session."""

from __future__ import annotations

import tempfile
import zipfile
from pathlib import Path

from py4j.java_gateway import JavaObject
from pyspark.sql import SparkSession

SOURCE = Path(__file__).with_name("Measure.java")
#: Class loaders by the application that has the jar.
_loaders: dict[str, JavaObject] = {}


def loader(spark: SparkSession) -> JavaObject:
    """A class loader of the driver that knows the compiled classes; executors fetch the jar from the driver."""
    app = spark.sparkContext.applicationId
    if app not in _loaders:
        jvm = spark.sparkContext._jvm
        parent = jvm.org.apache.spark.util.Utils.getContextOrSparkClassLoader()
        compiler = jvm.org.codehaus.janino.SimpleCompiler()
        compiler.setParentClassLoader(parent)
        compiler.cook(SOURCE.read_text())
        jar = Path(tempfile.mkdtemp(prefix="worldtop-kernels-"), "worldtop-kernels.jar")
        with zipfile.ZipFile(jar, "w") as out:
            for name, code in sorted(dict(compiler.getBytecodes()).items()):
                out.writestr(f"{name.replace('.', '/')}.class", bytes(code))
        spark.sparkContext._jsc.addJar(str(jar))
        urls = spark.sparkContext._gateway.new_array(jvm.java.net.URL, 1)
        urls[0] = jvm.java.io.File(str(jar)).toURI().toURL()
        _loaders.clear()
        _loaders[app] = jvm.java.net.URLClassLoader(urls, parent)
    return _loaders[app]


def measure(spark: SparkSession, settings: str, size: int, step: int, lanes: int, shares: bool) -> JavaObject:
    """The function that takes sorted slices to what each setting stores and does; see Measure.java."""
    jvm, gateway = spark.sparkContext._jvm, spark.sparkContext._gateway
    values = gateway.new_array(jvm.java.lang.Object, 5)
    values[0], values[1], values[2], values[3], values[4] = settings, jvm.java.lang.Long.valueOf(size), jvm.java.lang.Long.valueOf(step), lanes, shares
    made = jvm.java.lang.Class.forName("worldtop.kernels.Measure", True, loader(spark)).getConstructors()[0]
    return made.newInstance(values)
