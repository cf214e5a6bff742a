"""Training-data operators: licence scan, quality, token store, dedup, decontamination, BPE.

Nothing outside this subpackage imports it; deleting it leaves the rest of the library whole.
"""
