"""What-if analysis with two conflicting goals: frontiers, range loss, optimal ranges."""
