"""Planning of patterns on the driver: symmetry, core, orderings, shape classes, visit order."""
