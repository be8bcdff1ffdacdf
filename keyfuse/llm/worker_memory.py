"""What has been freed goes back to the system: by Python workers, which outlive their tasks and idle beside the JVM, and by the driver's JVM, whose C library keeps what compiling many plans took."""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator
from functools import wraps

import pyarrow as pa
from py4j.protocol import Py4JError
from pyspark.sql import SparkSession


def give_back() -> None:
    """Hand freed memory of Arrow and of the C library back to the system, where the library can (glibc)."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def trim_driver(spark: SparkSession) -> bool:
    """Let the driver's JVM hand freed memory outside its heap back to the system. Says whether it could: Java has had the command since 17.0.9, for glibc."""
    jvm, gateway = spark.sparkContext._jvm, spark.sparkContext._gateway
    try:  # the server's own class is hidden, so its method is called by the public interface
        call = next(m for m in jvm.java.lang.Class.forName("javax.management.MBeanServer").getMethods() if m.getName() == "invoke")
        told = gateway.new_array(jvm.java.lang.Object, 4)
        told[0], told[1] = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand"), "systemTrimNativeHeap"
        call.invoke(jvm.java.lang.management.ManagementFactory.getPlatformMBeanServer(), told)
    except Py4JError:
        return False
    return True


def lean(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], forget: Callable[[], None] | None = None):
    """``run``, a function for mapInArrow, followed by ``forget`` (which empties caches) and :func:`give_back` when its task ends, failed or not."""

    @wraps(run)
    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            if forget is not None:
                forget()
            give_back()

    return task
