"""Representative sampling and itemset mining for very large transaction tables, on Spark.

A large base sample is drawn and only its single items are counted; a much smaller kept sample
whose single-item supports follow those of the base sample is derived from it by trimming or
growing; any miner then runs on the kept sample.
"""
