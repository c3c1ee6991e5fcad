"""Java classes of this package on driver and executors: translated by the compiler that Spark itself brings, sent as a jar."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from py4j.java_gateway import JavaObject
from pyspark.sql import SparkSession

#: The class and the folder of its jar, which goes when Python ends.
_LOADED: dict[str, tuple[JavaObject, tempfile.TemporaryDirectory]] = {}


def available(spark: SparkSession) -> bool:
    """Whether the session has a driver's JVM at hand (a Connect session has none)."""
    return hasattr(spark, "_jsparkSession")


def java_class(spark: SparkSession, name: str) -> JavaObject:
    """The class linkrisk.<name> of <name>.java beside this module; its objects may go into tasks."""
    app = f"{spark.sparkContext.applicationId}-{name}"
    if app not in _LOADED:
        compiler = spark._jvm.org.codehaus.janino.SimpleCompiler()
        compiler.cook(Path(__file__).with_name(f"{name}.java").read_text())
        folder = tempfile.TemporaryDirectory(prefix="linkrisk-jar-")
        jar = os.path.join(os.path.realpath(folder.name), f"linkrisk-{name}.jar")
        with zipfile.ZipFile(jar, "w") as z:
            for entry in compiler.getBytecodes().items():
                z.writestr(entry[0].replace(".", "/") + ".class", bytes(entry[1]))
        spark.sparkContext._jsc.addJar(jar)
        _LOADED[app] = compiler.getClassLoader().loadClass(f"linkrisk.{name}"), folder
    return _LOADED[app][0]
