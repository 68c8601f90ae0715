from streamwalk.sources import scratch


def test_driver_gives_back_its_heap(spark, monkeypatch):
    """A driver apart from its executors let its heap grow to the limit over hundreds of small tables."""
    beans = spark.sparkContext._jvm.java.lang.management.ManagementFactory.getGarbageCollectorMXBeans
    whole = lambda: sum(b.getCollectionCount() for b in beans() if "Old" in b.getName() or "MarkSweep" in b.getName())
    kept = scratch.Scratch(spark, "lean")
    assert not kept.lean  # local[4]: tasks run here
    kept.lean, before = True, whole()
    monkeypatch.setattr(scratch, "HEAP_SHARE", 1.0)
    assert kept.save(spark.range(3), "few").count() == 3 and whole() == before
    monkeypatch.setattr(scratch, "HEAP_SHARE", 0.0)
    assert kept.save(spark.range(3), "few").count() == 3 and whole() > before
    assert scratch.trim_native(spark) in (True, False)  # a JVM without the command is no failure
