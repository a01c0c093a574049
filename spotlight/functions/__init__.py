"""Part of the spotlight engine."""
