"""Training-data operators. Nothing outside this folder imports it; every module is self-contained."""
