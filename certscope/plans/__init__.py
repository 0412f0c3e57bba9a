"""Plans that combine operators: stakeholder reports, dashboards, case study."""
