"""Frequent-itemset mining on Spark whose work stays level across unequal workers."""
