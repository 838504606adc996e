"""Methods: mining, maintenance, generalization, recommendation, propagation."""
