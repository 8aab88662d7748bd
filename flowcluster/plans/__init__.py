"""Whole runs: bulk, sequential, distributed, and the experiments over them."""
