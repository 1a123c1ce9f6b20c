"""Plan helpers: lineage cuts, size-checked broadcasts, physical-plan inspection."""
