"""Incremental CP decomposition of growing sparse tensors, expressed as Spark DataFrame plans."""
