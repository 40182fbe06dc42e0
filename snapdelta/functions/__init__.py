"""Part of snapdelta."""
