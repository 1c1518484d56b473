"""Sequenced, current and representational queries over period-stamped nested documents."""
