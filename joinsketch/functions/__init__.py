"""Part of joinsketch."""
