"""Part of mklayout."""
