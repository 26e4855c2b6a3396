"""Storage, frontiers, slices and enumeration."""
