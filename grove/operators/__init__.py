"""Twig joins: cursor form, set form, and the baselines."""
