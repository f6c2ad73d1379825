"""Readers, synthetic encodings, splits and the model store."""
