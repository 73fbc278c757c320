"""Insert streams, windows and stateful operators."""
