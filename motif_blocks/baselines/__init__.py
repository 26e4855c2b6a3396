"""The strategies that enumeration is compared with; all give the same rows."""
