"""Site policies, the mediator's rounds, fusion strategies and studies."""
