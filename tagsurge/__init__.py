"""Emergent-topic analytics on Spark: which tag pairs co-occur more than their history predicts."""
