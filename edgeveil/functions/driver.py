"""The driver's own memory."""

from __future__ import annotations

from py4j.protocol import Py4JError
from pyspark.sql import SparkSession


def give_back(spark: SparkSession) -> bool:
    """Hands memory that the driver's JVM has freed outside its heap back to the system, which else grows with every plan compiled; False where the JVM has no such command (it is in Java 17 and later, on Linux)."""
    jvm, new = spark.sparkContext._jvm, spark.sparkContext._gateway.new_array
    try:
        # by the interface's method: the server's own class is not open to calls
        invoke = next(m for m in jvm.java.lang.Class.forName("javax.management.MBeanServer").getMethods() if m.getName() == "invoke")
        none, kinds, values = new(jvm.Object, 1), new(jvm.String, 1), new(jvm.Object, 4)
        none[0], kinds[0] = new(jvm.String, 0), "[Ljava.lang.String;"
        values[0], values[1], values[2], values[3] = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand"), "systemTrimNativeHeap", none, kinds
        invoke.invoke(jvm.java.lang.management.ManagementFactory.getPlatformMBeanServer(), values)
    except Py4JError:
        return False
    return True
